"""Best-fit packing of tokenised documents by sum of squares.

Open sequences are known only by their residual gap. An item goes where the sum of the
squared counts of open sequences per gap becomes smallest, which keeps the gaps spread
out and leaves few of them behind.

The rule looks at lengths alone, so the plan is made for the table of lengths (at most
``capacity`` counts), whatever the number of documents. Equal items are interchangeable
and are placed in a bounded number of steps per length, one by one while they are few.
The plan is a bounded list of patterns with multiplicities; items of one length are
numbered and take the plan's places in turn.
"""

from __future__ import annotations

import json
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bpe import PATTERN, PieceEncoder
from .common import durable, numbered, require

CAPACITY, END_ID = 1024, 2
#: Steps in which the items of one length are placed, at most.
STEPS = 256
#: Rows that one task numbers.
NUMBERED = 1 << 18


@lru_cache(maxsize=2)
def encoding_from_json(path: str):
    """The byte-level BPE of a tokenizers file, and its added tokens.

    Its ids are the ranks of its merges, so merging by rank gives the ids that
    tokenizers gives; a file whose merges are not in the order of ids is refused, as is
    one with a normaliser or with added tokens that take white space or words with them.
    """
    import tiktoken

    with open(path, encoding="utf-8") as file:
        whole = json.load(file)
    model, added = whole["model"], {a["content"]: a["id"] for a in whole["added_tokens"]}
    if whole["normalizer"] is not None or any(a["single_word"] or a["lstrip"] or a["rstrip"] for a in whole["added_tokens"]):
        raise ValueError("normalisers and added tokens that reach beyond themselves are not supported")
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    byte_of = {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(b for b in range(256) if b not in set(shown))}
    vocabulary = model["vocab"]
    ranks = {bytes(byte_of[c] for c in token): rank for token, rank in vocabulary.items() if token not in added}
    merged = [vocabulary["".join(m if isinstance(m, list) else m.split(" "))] for m in model["merges"]]
    if merged != sorted(merged) or len(set(merged)) != len(merged):
        raise ValueError("merges are not in the order of their ids")
    return tiktoken.Encoding("merges", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={}), added


def json_encoder(path: str, added_ids: bool = True) -> PieceEncoder:
    """By a tokenizers file. Strings of added tokens get their ids, as the library gives
    them; without ``added_ids`` they are ordinary text."""
    encoding, added = encoding_from_json(path)
    return PieceEncoder(regex.compile(PATTERN), encoding, added=added if added_ids else None)


def cut_lengths(n: int, capacity: int) -> list[tuple[int, int]]:
    """(start, length) of a document's pieces: full ones, with the short one first."""
    first = n % capacity
    starts = ([0] if first else []) + list(range(first, n, capacity))
    return [(s, (first if first and s == 0 else capacity)) for s in starts]


PIECES = "doc_id long, copy long, piece int, start long, length int, ids_crc32 long"


def token_pieces(docs: DataFrame, path: str, capacity: int = CAPACITY, end_id: int = END_ID, added_ids: bool = True) -> DataFrame:
    """One row per piece of each document: its place, length and checksum of its ids."""
    require(docs, "doc_id", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = json_encoder(path, added_ids)
        end = np.array([end_id], dtype="<u4").tobytes()
        for batch in batches:
            docs_, copies, pieces, starts, lengths, sums = [], [], [], [], [], []
            for doc, copy, raw in zip(batch["doc_id"].to_pylist(), batch["copy"].to_pylist(), encoder.encode_all(batch["text"].to_pylist())):
                raw += end
                for place, (start, length) in enumerate(cut_lengths(len(raw) // 4, capacity)):
                    docs_.append(doc)
                    copies.append(copy)
                    pieces.append(place)
                    starts.append(start)
                    lengths.append(length)
                    sums.append(zlib.crc32(raw[4 * start : 4 * (start + length)]))
            kinds = [pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.int64()]
            yield pa.RecordBatch.from_arrays([pa.array(v, k) for v, k in zip((docs_, copies, pieces, starts, lengths, sums), kinds)], names=[c.split()[0] for c in PIECES.split(", ")])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.monotonically_increasing_id().alias("copy"), F.coalesce("text", F.lit("")).alias("text"))
    return rows.mapInArrow(run, PIECES)


def sum_of_squares(lengths: list[int], capacity: int) -> list[list[int]]:
    """Patterns (the lengths of each sequence, in order) for items taken in this order.

    With N[g] open sequences of gap g, an item of length s put into gap g changes the sum
    of squares by 2 * (N[g - s] - N[g]) + 2, or 1 - 2 * N[g] where it fills the gap. Ties
    prefer the smallest gap. A sequence is opened only for an item that fits no gap: the
    whole table of lengths is known, so no gap is kept for items yet to come.
    """
    counts = np.zeros(capacity + 1, dtype=np.int64)
    open_: list[list[int]] = [[] for _ in range(capacity + 1)]
    out: list[list[int]] = []
    for s in lengths:
        gaps = counts[s:capacity]
        change = 2 * (counts[: capacity - s] - gaps) + 2
        if len(change):
            change[0] = 1 - 2 * gaps[0]
            change[gaps == 0] = np.iinfo(np.int64).max
            best = int(change.argmin())
        if len(change) and gaps[best]:
            gap = best + s
            sequence = open_[gap].pop()
            counts[gap] -= 1
        else:
            gap, sequence = capacity, len(out)
            out.append([])
        out[sequence].append(s)
        if gap - s:
            open_[gap - s].append(sequence)
            counts[gap - s] += 1
    return out


def plan(counts: dict[int, int], capacity: int = CAPACITY, steps: int = STEPS) -> list[tuple[int, list[int]]]:
    """(multiplicity, lengths) patterns that place every item of the table of lengths.

    Items are taken by falling length, as ``sum_of_squares`` would take them. Where all
    open sequences can take fewer items of a length than there are, each takes what it
    can, whatever the order, and the rest fills new sequences: that is done at once.
    Otherwise items are placed one by one, or ``1 / steps`` of their length's count at a
    time where that is more, each step where the squared counts become smallest.
    """
    total = np.zeros(capacity + 1, dtype=np.int64)
    open_: list[list[list]] = [[] for _ in range(capacity + 1)]  # per gap, [pattern, multiplicity], last in first out

    def put(gap: int, pattern: tuple, n: int) -> None:
        total[gap] += n
        if open_[gap] and open_[gap][-1][0] == pattern:
            open_[gap][-1][1] += n
        else:
            open_[gap].append([pattern, n])

    def move(gap: int, n: int, items: tuple) -> None:
        total[gap] -= n
        while n:
            pattern, held = open_[gap][-1]
            took = min(n, held)
            if took == held:
                open_[gap].pop()
            else:
                open_[gap][-1][1] -= took
            put(gap - sum(items), pattern + items, took)
            n -= took

    for s in sorted(counts, reverse=True):
        left, step = counts[s], -(-counts[s] // steps)
        gaps = np.arange(s, capacity)
        while left:
            room = int((gaps // s * total[s:capacity]).sum())
            if room <= left:
                for gap in (np.flatnonzero(total[s:capacity]) + s).tolist():
                    move(gap, int(total[gap]), (s,) * (gap // s))
                whole, rest = divmod(left - room, capacity // s)
                if whole:
                    put(capacity - s * (capacity // s), (s,) * (capacity // s), whole)
                if rest:
                    put(capacity - s * rest, (s,) * rest, 1)
                break
            held = total[s:capacity]
            at_once = np.minimum(held, min(step, left))
            change = 2 * (total[: capacity - s] - held) + 2 * at_once
            change[0] = at_once[0] - 2 * held[0]
            change[held == 0] = np.iinfo(np.int64).max
            best = int(change.argmin())
            n = int(at_once[best])
            move(best + s, n, (s,))
            left -= n
    seen: dict[tuple, int] = {}
    for pattern, n in (x for gap in open_ for x in gap):
        seen[pattern] = seen.get(pattern, 0) + n
    return [(n, list(pattern)) for pattern, n in seen.items()]


def places(patterns: list[tuple[int, list[int]]]) -> dict[int, np.ndarray]:
    """Per length, rows (first number, first sequence, offset) in ascending number."""
    found: dict[int, list] = {}
    used: dict[int, int] = {}
    sequence = 0
    for multiplicity, pattern in patterns:
        offset = 0
        for s in pattern:
            found.setdefault(s, []).append((used.get(s, 0), sequence, offset))
            used[s] = used.get(s, 0) + multiplicity
            offset += s
        sequence += multiplicity
    return {s: np.array(v, dtype=np.int64) for s, v in found.items()}


def pack(docs: DataFrame, path: str, capacity: int = CAPACITY, end_id: int = END_ID, added_ids: bool = True) -> DataFrame:
    """Every piece of every document with its sequence and its offset there.

    Null and empty texts are their end id alone; very long ones are cut into pieces of
    ``capacity``; pieces of one length are placed in the order of (doc_id, piece) within
    a numbering cell; repeated rows are packed each by itself; an empty table packs nothing; other columns are ignored. Pieces are kept in
    the shared folder, so texts are tokenised once; what the driver gathers is the
    table of lengths, at most ``capacity`` rows, and what is sent to the tasks is the
    plan, whose size does not depend on the number of documents.
    """
    pieces = durable(token_pieces(docs, path, capacity, end_id, added_ids))
    counts = {r["length"]: r["n"] for r in pieces.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()}
    table = pieces.sparkSession.sparkContext.broadcast(places(plan(counts, capacity)))

    def assign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lengths, numbers = batch["length"].to_numpy(), batch["number"].to_numpy()
            sequence, offset = np.zeros(len(lengths), dtype=np.int64), np.zeros(len(lengths), dtype=np.int64)
            for s in np.unique(lengths):
                mine = np.flatnonzero(lengths == s)
                rows = table.value[int(s)]
                at = np.searchsorted(rows[:, 0], numbers[mine], side="right") - 1
                sequence[mine] = rows[at, 1] + numbers[mine] - rows[at, 0]
                offset[mine] = rows[at, 2]
            yield pa.RecordBatch.from_arrays([batch["doc_id"], batch["piece"], batch["start"], pa.array(lengths.astype(np.int64)), batch["ids_crc32"], pa.array(sequence), pa.array(offset)], names=["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"])

    ranked = numbered(pieces, ["length"], ["doc_id", "copy", "piece"], "number", "copy", 64 + sum(counts.values()) // NUMBERED)
    return ranked.select("doc_id", "piece", "start", "length", "ids_crc32", "number").mapInArrow(assign, "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")
