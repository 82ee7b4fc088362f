"""Queries over given tables, rewritten with odd or planted rows, against their SQL."""

import datetime
from pathlib import Path

import duckdb
import pyarrow as pa
import pytest

from mdlseq.operators import baselines
from mdlseq.plans import catalog
from mdlseq.plans.lineage import settled

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "benchmark", "conversations")
SMALL, MIDDLE = "/root/testdata/sf0.001", "/root/testdata/sf0.01"


def rows(found) -> list[tuple]:
    plain = lambda v: round(v, 5) if isinstance(v, float) else tuple(v) if isinstance(v, list) else v
    return sorted((tuple(plain(v) for v in r) for r in found), key=repr)


def compare(spark, name: str, folder=SMALL) -> list[tuple]:
    """The query's rows, which are those of its SQL."""
    con = duckdb.connect()
    for t in TABLES:
        for path in Path(folder).glob(f"{t}.parquet"):
            con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{path}{'/*.parquet' if path.is_dir() else ''}')")
    got, want = catalog.QUERIES[name](spark, str(folder)), con.execute(catalog.ORACLES[name])
    assert got.columns == [c[0] for c in want.description]
    found = rows(got.collect())
    assert found == rows(want.fetchall())
    return found


def test_upper_case_letter_by_letter(spark, tmp_path):
    texts = ["gr\u00df\u00e9 a", "\u0149abc", "\ufb01x", "\u1fb3 \u1fbc", "\u0587", "stra\u00dfe", "", None, "\U00010428x", "\u01c6\u01c5"]
    spark.createDataFrame(list(enumerate(texts)), "item_id long, text string").coalesce(1).write.parquet(str(tmp_path / "benchmark.parquet"))
    got = {r[0]: r[2] for r in compare(spark, "op_strings", tmp_path)}
    assert got[0].startswith("GR\u1e9e\u00c9") and got[7] is None


def test_customers_stay_whole_in_pieces():
    cust = [c for c in range(40) for _ in range(c % 5 + 1)]
    table = pa.table({"cust": cust, "items": [["a", "b"]] * len(cust)})
    pieces = list(baselines._whole_customers(iter(table.to_batches(max_chunksize=7)), 20))
    assert [c for t, _ in pieces for c in t["cust"].to_pylist()] == cust and len(pieces) > 3
    for t, starts in pieces:
        own = t["cust"].to_pylist()
        assert [own[i] for i in starts] == sorted(set(own))


def test_sequences_write_no_more_than_the_transactions(spark, tmp_path):
    """Ends of sequences are not written: what is checkpointed is one row for each transaction."""
    rows = [(c, 10 * c + t, datetime.date(2024, 1, 1 + 3 * t), list("abcdefgh")) for c in range(30) for t in range(5)]
    tx = settled(spark.createDataFrame(rows, "cust long, tid long, day date, items array<string>"))
    folder = Path(spark.sparkContext._jsc.sc().getCheckpointDir().get().removeprefix("file:"))
    before = sum(f.stat().st_size for f in folder.rglob("*") if f.is_file())
    assert baselines.sequences_all(tx, 20, max_len=3, max_items=1).count() == 8 + 8**2 + 8**3
    gaps = baselines.generalised_sequences(tx, 20, 3, 6, max_len=2, max_items=1)
    assert {r.support for r in gaps.collect()} == {30} and gaps.count() == 8 + 8**2
    assert sum(f.stat().st_size for f in folder.rglob("*") if f.is_file()) - before < 4 * before + 100_000


MOVED = (
    "attributes_planted", "decoded_pair", "due_planted", "every_other_week", "example_candidate_trace", "example_candidates",
    "example_costs", "example_growth", "example_intervals", "example_membership", "example_pattern", "example_ratios",
)


@pytest.mark.parametrize("name", MOVED)
def test_experiments_read_the_events(spark, name):
    """Their rows come from the given events, and are those of the SQL."""
    assert compare(spark, name, MIDDLE)
    assert "events" in catalog.ORACLES[name] and "VALUES ('" not in catalog.ORACLES[name]
