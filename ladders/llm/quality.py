"""Quality rules: compression bands.

Text that zstandard shrinks much more than prose of its length is repetitive or padded,
text that it hardly shrinks is noise. The ratio of raw to compressed bytes grows with
length, so its limits do too: they are given at a few lengths and interpolated over the
logarithm of the length. Fixed chunks are held to one pair of limits, since they are all
of one length; the last one ends with the text, so that every byte of a text longer than
a chunk lies in one. A document fails when more than a given share of its chunks does.
"""

from __future__ import annotations

import math
from bisect import bisect_right
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import require

SYMBOLS = "#*$%&|<>"


@dataclass(frozen=True)
class Bands:
    """Limits of the ratio by bytes of text: (bytes, least, most), and of chunks.

    The defaults lie a little above the largest ratio that labelled good prose of each
    length reaches; they are parameters, to be set anew for other languages or levels.
    """

    whole: tuple[tuple[int, float, float], ...] = (
        (256, 1.05, 1.95), (512, 1.10, 1.98), (1024, 1.20, 2.09), (2048, 1.30, 2.22), (4096, 1.40, 2.31),
        (8192, 1.50, 2.41), (16384, 1.60, 2.50), (65536, 1.70, 2.70), (1048576, 1.80, 3.40),
    )
    chunk_bytes: int = 2048
    chunk_least: float = 1.25
    chunk_most: float = 2.17
    chunk_share: float = 0.5
    level: int = 3

    def limits(self, size: int) -> tuple[float, float]:
        at = bisect_right([b for b, _, _ in self.whole], size)
        if at == 0 or at == len(self.whole):
            return self.whole[max(0, at - 1)][1:]
        (a, low_a, high_a), (b, low_b, high_b) = self.whole[at - 1], self.whole[at]
        x = math.log(size / a) / math.log(b / a)
        return low_a + x * (low_b - low_a), high_a + x * (high_b - high_a)


def counts(text: str) -> tuple[int, int, int, int, int]:
    """(n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words) of a text."""
    words = text.encode().split()  # bytes split at ASCII white space only
    n = len(words)
    chars = len(text) - sum(map(text.count, " \t\n\v\f\r"))
    symbols = sum(map(text.count, SYMBOLS))
    lines = [line for line in text.split("\n") if line.strip(" \t\n\v\f\r")]
    dup = len(lines) - len(set(lines))
    repeats = 0
    if n > 2:
        windows = list(zip(words, words[1:], words[2:]))
        seen: set = set()
        again = {w for w in windows if w in seen or seen.add(w)}
        if again:
            marked = bytearray(n)
            for i, w in enumerate(windows):
                if w in again:
                    marked[i] = marked[i + 1] = marked[i + 2] = 1
            repeats = sum(marked)
    return n, chars, symbols, dup, repeats


class Judge:
    def __init__(self, bands: Bands):
        self.bands, self.zstd = bands, zstandard.ZstdCompressor(level=bands.level)

    def ratio(self, raw: bytes) -> float:
        return len(raw) / len(self.zstd.compress(raw)) if raw else 0.0

    def passes(self, raw: bytes) -> tuple[bool, float, float]:
        """(verdict, whole ratio, share of chunks outside their limits)."""
        bands = self.bands
        whole = self.ratio(raw)
        least, most = bands.limits(len(raw))
        step = bands.chunk_bytes
        chunks = [raw[i : i + step] for i in range(0, len(raw) - step + 1, step)]
        if chunks and len(raw) % step:
            chunks.append(raw[-step:])
        ratios = [self.ratio(c) for c in chunks]
        outside = sum(not bands.chunk_least <= r <= bands.chunk_most for r in ratios) / len(ratios) if ratios else 0.0
        return bool(raw) and least <= whole <= most and outside <= bands.chunk_share, whole, outside


RULES = "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, ratio double, chunks_outside double"


def quality(docs: DataFrame, bands: Bands = Bands()) -> DataFrame:
    """Counts, ratios and verdict per row.

    base_failed: fewer than 50 words, or more than half of the words in repeated windows
    of three. kept: not base_failed and inside the bands. A null text counts as empty
    and fails; a very long one is read whole; the bands hold their limits themselves, so a
    ratio that meets one passes; repeated rows get equal verdicts; an empty table gives none;
    other columns are ignored. Each row is judged where it is read: no shuffle.
    """
    require(docs, "doc_id", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        judge = Judge(bands)
        kinds = [pa.int64()] * 6 + [pa.bool_()] * 2 + [pa.float64()] * 2
        for batch in batches:
            rows = []
            for doc, text in zip(batch["doc_id"].to_pylist(), batch["text"]):
                text = text.as_py()
                found = counts(text)
                failed = found[0] < 50 or 100 * found[4] > 50 * found[0]
                verdict, whole, outside = judge.passes(text.encode())
                rows.append((doc, *found, failed, not failed and verdict, whole, outside))
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], kinds[i]) for i in range(10)], names=[c.split()[0] for c in RULES.split(", ")])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text")).mapInArrow(run, RULES)


def keep_good(docs: DataFrame, bands: Bands = Bands()) -> DataFrame:
    """``docs`` without the rows that fail; all columns stay as they are."""
    require(docs, "text")

    @F.pandas_udf("boolean")
    def good(texts):
        judge = Judge(bands)

        def verdict(text: str) -> bool:
            n, *_, repeats = counts(text)
            return n >= 50 and 100 * repeats <= 50 * n and judge.passes(text.encode())[0]

        return texts.map(verdict)

    return docs.where(good(F.coalesce("text", F.lit(""))))
