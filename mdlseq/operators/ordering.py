"""Ordering knowledge: the permutations of a pattern that occur, and what they say about its order."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from mdlseq.operators.scoring import KEYS


def permutations(occ: DataFrame, ties: str = "eid") -> DataFrame:
    """(seq_key, symbols, perm, cnt, share): orders of the symbols, by tick and then event number.  With
    ``ties="set"`` symbols of one tick have no order among them: they are joined by ``=``, by name."""
    if ties == "set":
        by_time = F.array_sort(F.transform("own", lambda o: F.struct(o["tick"].alias("tick"), o["symbol"].alias("symbol"))))
        first = F.struct(F.lit(None).cast("long").alias("tick"), F.lit("").alias("perm"))
        mark = lambda s, o: F.when(s["tick"].isNull(), "").when(s["tick"] == o["tick"], "=").otherwise(">")
        perm = F.aggregate(by_time, first, lambda s, o: F.struct(o["tick"].alias("tick"), F.concat(s["perm"], mark(s, o), o["symbol"]).alias("perm")))["perm"]
    else:
        by_time = F.array_sort(F.transform("own", lambda o: F.struct(o["pos"], o["symbol"])))
        perm = F.array_join(F.transform(by_time, lambda o: o["symbol"]), ">")
    counts = occ.groupBy(*KEYS, perm.alias("perm")).agg(F.count(F.lit(1)).alias("cnt"))
    return counts.withColumn("share", F.col("cnt") / F.sum("cnt").over(Window.partitionBy(*KEYS)))


def ordering_class(perms: DataFrame, dominance: float = 0.5) -> DataFrame:
    """(seq_key, symbols, n_perms, top_share, entropy, ordering): total with one permutation, partial if the
    most frequent one has more than ``dominance``, else unordered; the entropy is in bits over its maximum."""
    out = perms.groupBy(*KEYS).agg(F.count(F.lit(1)).alias("n_perms"), F.max("share").alias("top_share"), F.sum(-F.col("share") * F.log2("share")).alias("bits"))
    entropy = F.when(F.col("n_perms") == 1, 0.0).otherwise(F.col("bits") / F.log2("n_perms"))
    label = F.when(F.col("n_perms") == 1, "total").when(F.col("top_share") > dominance, "partial").otherwise("unordered")
    return out.select(*KEYS, "n_perms", "top_share", entropy.alias("entropy"), label.alias("ordering"))


def precedence(occ: DataFrame) -> DataFrame:
    """(seq_key, symbols, a, b, share): how often symbol a comes before symbol b, a < b by name."""
    pairs = occ.select(*KEYS, F.posexplode("own").alias("i", "x"), "own").select(*KEYS, "x", F.explode(F.slice("own", F.col("i") + 2, F.size("own"))).alias("y"))
    return pairs.groupBy(*KEYS, F.col("x.symbol").alias("a"), F.col("y.symbol").alias("b")).agg(F.avg((F.col("x.pos") < F.col("y.pos")).cast("double")).alias("share"))
