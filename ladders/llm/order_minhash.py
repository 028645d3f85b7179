"""Document fingerprints by Order MinHash.

Every k-mer of code points is numbered by how often it occurred before, so repeats
are told apart. For each of ``draws`` random orders the ``tuple_size`` smallest
numbered k-mers are picked, put back into text order, and hashed as a tuple. Two
texts agree in a draw only if they share the picked k-mers *and* their order, which
makes the share of equal draws follow edit distance and not only content.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import require

K, DRAWS, TUPLE_SIZE = 8, 32, 2
#: 128 consecutive doc_ids share a block, 1024 blocks a wide one: keys of the shuffle, not limits.
BLOCK_BITS, WIDE_BITS = 7, 10

_ODD = np.uint64(0x9E3779B97F4A7C15)
_MIX = np.uint64(0xD6E8FEB86659FD93)


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(32))) * _MIX
    return x ^ (x >> np.uint64(29))


class OrderMinHash:
    """``fingerprint(text)`` is ``draws`` groups of eight hex digits; '' for no text."""

    def __init__(self, k: int = K, draws: int = DRAWS, tuple_size: int = TUPLE_SIZE, seed: int = 1):
        if k & (k - 1) or k < 1:
            raise ValueError("k must be a power of two")
        self.k, self.draws, self.tuple_size = k, draws, tuple_size
        self.factors = np.random.default_rng(seed).integers(0, 2**63, draws, dtype=np.uint64) * np.uint64(2) + np.uint64(1)

    def grams(self, text: str) -> np.ndarray:
        """Hashes of the k-mers in text order; a text of at most k code points is one k-mer."""
        if len(text) <= self.k:
            return np.frombuffer(hashlib.blake2b(text.encode(), digest_size=8).digest(), dtype=np.uint64)
        out = np.frombuffer(text.encode("utf-32-le"), dtype=np.uint32) * _ODD
        out ^= out >> np.uint64(31)
        width = 1
        while width < self.k:  # a k-mer of 2w code points joins two neighbours of w
            joined = out[:-width] * _MIX
            joined += out[width:]
            out, width = joined, width * 2
        return _mixed(out)

    @staticmethod
    def occurrences(grams: np.ndarray) -> np.ndarray:
        """How many equal k-mers stand before each: sort (hash, place), count along runs."""
        n = len(grams)
        bits = np.uint64(max(1, int(n - 1).bit_length()))
        index = np.arange(n, dtype=np.uint64)
        packed = grams >> bits
        packed <<= bits
        packed |= index
        packed.sort()
        head = packed >> bits
        again = np.flatnonzero(head[1:] == head[:-1]) + 1  # places in sorted order that repeat the one before
        out = np.zeros(n, dtype=np.uint64)
        if len(again):
            start = np.ones(len(again), dtype=bool)
            start[1:] = again[1:] != again[:-1] + 1
            first = np.flatnonzero(start)
            since = np.arange(len(again)) - np.repeat(first, np.diff(np.append(first, len(again)))) + 1
            out[(packed[again] & ((np.uint64(1) << bits) - np.uint64(1))).astype(np.int64)] = since.astype(np.uint64)
        return out

    def _smallest(self, base: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Values and places of the tuple_size smallest per draw, smallest first."""
        block = np.multiply.outer(self.factors, base)
        rows, best, place = np.arange(self.draws), [], []
        for _ in range(min(self.tuple_size, len(base))):
            at = block.argmin(axis=1)
            best.append(block[rows, at])
            place.append(at)
            block[rows, at] = 0xFFFFFFFFFFFFFFFF
        return np.array(best), np.array(place)

    def values(self, text: str) -> np.ndarray:
        grams = self.grams(text)
        base = _mixed(grams + self.occurrences(grams) * _ODD)
        best, place = self._smallest(base[:4096])
        for lo in range(4096, len(base), 4096):
            more, at = self._smallest(base[lo : lo + 4096])
            best, place = np.concatenate((best, more)), np.concatenate((place, at + lo))
            keep = np.argsort(best, axis=0, kind="stable")[: self.tuple_size]
            best, place = np.take_along_axis(best, keep, 0), np.take_along_axis(place, keep, 0)
        place.sort(axis=0)
        out = np.zeros(self.draws, dtype=np.uint64)
        for row in place:
            out = _mixed(out * _ODD + grams[row])
        return (out >> np.uint64(32)).astype(">u4")

    def fingerprint(self, text: str | None) -> str:
        return self.values(text).tobytes().hex() if text else ""


def likeness(a: str, b: str) -> float:
    """Share of equal draws; two empty texts are alike, an empty and another are not."""
    if not a or not b:
        return float(a == b)
    pairs = len(a) // 8
    return sum(a[8 * i : 8 * i + 8] == b[8 * i : 8 * i + 8] for i in range(pairs)) / pairs


def fingerprints(docs: DataFrame, text: str = "text", name: str = "fingerprint", **options) -> DataFrame:
    """``docs`` with a fingerprint column; null and empty texts get ''. No shuffle."""
    require(docs, text)
    maker = OrderMinHash(**options)

    @F.pandas_udf("string")
    def of(texts):
        return texts.map(maker.fingerprint)

    return docs.withColumn(name, of(F.coalesce(F.col(text), F.lit(""))))


def with_next(docs: DataFrame) -> DataFrame:
    """(doc_id, text, next_text): the text of the next greater doc_id; the last gets the first's.

    Texts are shuffled once, by blocks of neighbouring ids; inside a block the next row
    is a window's lead. Only the first text of every block moves a second time, to the
    block before it, and only block numbers are looked up across wider blocks. Rows with
    one doc_id follow each other by a hash of their text; rows without one follow among
    themselves, and the last of these is followed by an empty text.
    """
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    rows = rows.withColumn("block", F.shiftright("doc_id", BLOCK_BITS)).withColumn("tie", F.xxhash64("text"))
    in_block = Window.partitionBy("block").orderBy("doc_id", "tie")
    led = rows.withColumn("lead_text", F.lead("text").over(in_block)).withColumn("is_last", F.lead("doc_id").over(in_block).isNull())
    blocks = rows.groupBy("block").agg(F.count(F.lit(1)).alias("_n")).select("block", F.shiftright("block", WIDE_BITS).alias("wide"))
    tops = blocks.groupBy("wide").agg(F.max("block").alias("top"))
    everything = Window.orderBy("wide")
    tops = tops.select("wide", F.coalesce(F.lag("top").over(everything), F.max("top").over(everything.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))).alias("top_before"))
    before = blocks.withColumn("before", F.lag("block").over(Window.partitionBy("wide").orderBy("block"))).join(tops, "wide")
    before = before.select("block", F.coalesce("before", "top_before").alias("before"))
    firsts = rows.withColumn("rn", F.row_number().over(in_block)).filter("rn = 1").select("block", F.col("text").alias("first_text"))
    firsts = firsts.join(before, "block").select(F.col("before").alias("block"), "first_text")
    joined = led.join(firsts, "block", "left")
    return joined.select("doc_id", "text", F.coalesce(F.when(F.col("is_last"), F.col("first_text")).otherwise(F.col("lead_text")), F.lit("")).alias("next_text"))


def edited(text: str, other: str) -> str:
    """``text`` with its last quarter of code points replaced by the first as many of ``other``."""
    quarter = len(text) // 4
    return text[: len(text) - quarter] + other[:quarter]


EDIT_SCHEMA = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def edit_report(docs: DataFrame, **options) -> DataFrame:
    """Fingerprints of every text and of its edited form, and their likenesses.

    A null text counts as empty; a very long one is read whole, block by block; of equal
    draws the first k-mer in the text is picked; one row is its own next document; repeated
    rows give repeated results; an empty table gives none. Other columns of ``docs`` are ignored.
    """
    require(docs, "doc_id", "text")
    maker = OrderMinHash(**options)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        recent: dict[str, str] = {}

        def of(text: str) -> str:
            found = recent.get(text)
            if found is None:
                if len(recent) >= 16:
                    del recent[next(iter(recent))]
                found = recent[text] = maker.fingerprint(text)
            return found

        for batch in batches:
            out = []
            for doc, text, other in zip(batch["doc_id"].to_pylist(), batch["text"], batch["next_text"]):
                text, other = text.as_py(), other.as_py()
                changed = edited(text, other)
                own, new, nxt = of(text), maker.fingerprint(changed), of(other)
                out.append((doc, len(text), hashlib.sha256(changed.encode()).hexdigest(), own, new, likeness(own, new), likeness(own, nxt)))
            kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64()]
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], kinds[i]) for i in range(7)], names=[c.split()[0] for c in EDIT_SCHEMA.split(", ")])

    return with_next(docs).mapInArrow(run, EDIT_SCHEMA)
