"""Token counts and token ids, chunk by chunk.

A text is cut where no token of the vocabulary can reach across, and each distinct chunk is encoded once by
the tokenizer's library and kept; a batch sends only its new chunks to the library.  Where a text holds
anything for which the cut is not proven safe, the library gets it whole.
"""

from __future__ import annotations

import base64
import os
import re
import struct
from collections.abc import Iterator
from pathlib import Path

import pandas as pd
from mdlseq import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

from mdlseq.llm.common import table, text_or_empty

KEPT = 150_000
BATCH_BYTES = 4_000_000
SPACE = "▁"
_MODELS: dict = {}


class ChunkCache(dict):
    """What ``encode`` gives for each chunk, in two generations of ``KEPT`` chunks: frequent ones stay."""

    def __init__(self, encode):
        super().__init__()
        self.encode, self.old = encode, {}

    def __missing__(self, chunk: str):
        found = self.old.get(chunk)
        if found is None:
            found = self.encode(chunk)
        if len(self) >= KEPT:
            self.old = dict(self)
            self.clear()
        self[chunk] = found
        return found


class UnsafeCut(KeyError):
    """A chunk at whose end the text must not be cut."""


def batches_of(texts: pd.Series) -> Iterator[list[str]]:
    """The texts in runs of about ``BATCH_BYTES`` bytes; a longer text is a run of its own."""
    run, size = [], 0
    for t in texts:
        own = len(t) if t.isascii() else len(t.encode("utf-8", "surrogatepass"))
        if run and size + own > BATCH_BYTES:
            yield run
            run, size = [], 0
        run.append(t)
        size += own
    if run:
        yield run


class PieceCounter:
    """Counts of a sentencepiece model with a leading space mark.

    A cut before a single space between two other characters is safe if no piece holds the space mark after
    another character, which is looked up in the vocabulary, and if the text has no space mark of its own: what
    follows stands for itself, as the library puts the mark before it again.  Runs of spaces, and spaces at
    the ends, stay inside their chunk, which the library sees as it is.
    """

    CUT = re.compile(r"(?<=[^ ]) (?=[^ ])")

    def __init__(self, path: str):
        import sentencepiece

        self.model = sentencepiece.SentencePieceProcessor(model_file=path)
        pieces = (self.model.id_to_piece(i) for i in range(self.model.vocab_size()))
        self.cuts = not any(SPACE in p.lstrip(SPACE) for p in pieces) and self.model.encode("a b") == [*self.model.encode("a"), *self.model.encode("b")]
        self.kept = ChunkCache(lambda chunk: len(self.model.encode(chunk)))

    def whole(self, texts: list[str]) -> list[int]:
        return [len(x) for x in self.model.encode(texts, num_threads=1)]

    def safe(self, text: str) -> bool:
        return self.cuts and SPACE not in text

    def chunks(self, text: str) -> list[str]:
        return self.CUT.split(text) if "  " in text or text[:1] == " " or text[-1:] == " " else text.split(" ")

    def count(self, texts: list[str]) -> list[int]:
        out = [sum(map(self.kept.__getitem__, self.chunks(t))) if self.safe(t) else None for t in texts]
        rest = [i for i, n in enumerate(out) if n is None]
        for i, n in zip(rest, self.whole([texts[i] for i in rest]), strict=True):
            out[i] = n
        return out


class ByteIds:
    """Ids of a byte-level vocabulary whose pre-tokens take at most the last space of a run.

    Every run of blanks starts a pre-token, so a text may be cut before each run of spaces, tabs and line
    ends.  Texts with single spaces only are split at them; chunks that end in a blank, and texts with the
    special string, need more care or the library.  The same vocabulary as ranks, which lies beside the
    file, encodes single chunks with less overhead than the library.
    """

    CHUNK = re.compile(r"[ \n\t\r]*[^ \n\t\r]+|[ \n\t\r]+\Z")
    SPECIAL = "<|endoftext|>"

    def __init__(self, path: str):
        self.path, self.library = path, None
        self.ranks = self.load_ranks(path.removesuffix(".json") + ".tiktoken")
        self.chunks, self.spaced = ChunkCache(self.of_chunk), ChunkCache(self.of_word)

    def load_ranks(self, path: str):
        if not os.path.exists(path):
            return None
        import tiktoken

        ranks = {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, Path(path).read_bytes().splitlines())}
        return tiktoken.Encoding(path, pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={}).encode_ordinary

    def whole(self, text: str) -> bytes:
        if self.library is None:
            from tokenizers import Tokenizer

            self.library = Tokenizer.from_file(self.path)
        ids = self.library.encode(text, add_special_tokens=False).ids
        return struct.pack(f"<{len(ids)}I", *ids)

    def of_chunk(self, chunk: str) -> bytes:
        if chunk[-1].isspace() and chunk[-1] not in " \n\t\r":
            raise UnsafeCut(chunk)
        if not self.ranks:
            return self.whole(chunk)
        ids = self.ranks(chunk)
        return struct.pack(f"<{len(ids)}I", *ids)

    def of_word(self, word: str) -> bytes:
        if not word or word[-1].isspace():
            raise UnsafeCut(word)
        return self.of_chunk(" " + word)

    def ids(self, text: str) -> bytes:
        if self.SPECIAL in text:
            return self.whole(text)
        if "  " not in text:
            try:
                first, *words = text.split(" ")
                if words and first and not first[-1].isspace():
                    return self.chunks[first] + b"".join(map(self.spaced.__getitem__, words))
            except UnsafeCut:
                pass
        try:
            return b"".join(map(self.chunks.__getitem__, self.CHUNK.findall(text)))
        except UnsafeCut:
            return self.whole(text)


def model(kind: type, name: str):
    """The worker's own copy, loaded once; ``name`` is a file of the public tokenizers or a path."""
    if (kind, name) not in _MODELS:
        _MODELS[kind, name] = kind(name if "/" in name else _tokenizer_assets.path(name))
    return _MODELS[kind, name]


def piece_counts(name: str = "piece_bpe_32k.model"):
    """Arrow function: the number of pieces of each whole text (not null)."""

    @pandas_udf("long")
    def of_texts(frames: Iterator[pd.Series]) -> Iterator[pd.Series]:
        counter = model(PieceCounter, name)
        for texts in frames:
            yield pd.Series([n for run in batches_of(texts) for n in counter.count(run)], dtype="int64")

    return of_texts


def count_tokens(docs: DataFrame, text: str = "text", limit: int = 4096, name: str = "piece_bpe_32k.model") -> DataFrame:
    """``docs`` with ``n_bytes`` (UTF-8), ``n_tokens`` and ``over_limit``.  Null texts count as empty: no
    bytes, no tokens.  Each row is counted alone, so repeated rows change nothing; columns of these three names are
    replaced."""
    value = text_or_empty(text)
    out = docs.withColumns({"n_bytes": F.octet_length(value).cast("long"), "n_tokens": piece_counts(name)(value)})
    return out.withColumn("over_limit", F.col("n_tokens") > limit)


def op10_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tokens of every document by the 32k piece vocabulary."""
    return count_tokens(table(spark, sf_dir, "documents").select("doc_id", "text")).drop("text")
