"""Near-duplicate documents by min-max hashing.

Each of ``permutations`` cheap permutations of the shingle hashes yields two signature
values, its minimum and its maximum, so a signature of 2p values costs p evaluations.
Bands of ``rows`` values propose candidates; a link counts only once the full shingle
sets confirm it, and documents joined by links form a component.

No pair of a group of copies becomes a row. Texts with equal shingle sets are one
representative before any bucket is made. In each band bucket members are compared with
one leader. Where that leaves a bucket in several components, the members outside its
main component are gathered into blocks, and each bucket mate is compared with a whole
block at once, so every open pair of every bucket is decided and no bucket is capped.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import durable, require, unused
from .components import components

#: 28 bands of 5: a link at exactly 0.8 shares none with probability 1.4e-5.
PERMUTATIONS, ROWS = 70, 5
#: Stragglers that are compared with a bucket mate at once, and their shingles in all.
BLOCK, BLOCK_SHINGLES = 1024, 1 << 20
#: Pieces into which the members that face one leader are cut.
SALTS = 32

_A = np.uint64(0x9E3779B97F4A7C15)
_B = np.uint64(0xC2B2AE3D27D4EB4F)
_C = np.uint64(0x165667B19E3779F9)


class _Words(dict):
    """Word bytes to the eight bytes of its hash; emptied when full, so memory is bounded."""

    def __missing__(self, word: bytes) -> bytes:
        if len(self) >= 400_000:
            self.clear()
        found = self[word] = xxhash.xxh64_digest(word)
        return found


def shingle_hashes(text: str | None, width: int, words: _Words) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the word shingles; fewer words are one shingle.

    A-Z is lower-cased; words are what ASCII white space separates. No text or no word
    gives an empty set.
    """
    parts = text.encode().lower().split() if text else []
    if not parts:
        return np.empty(0, dtype=np.uint64)
    codes = np.frombuffer(b"".join(map(words.__getitem__, parts)), dtype=np.uint64)
    n = len(codes)
    span = min(width, n)
    out = codes[: n - span + 1].copy()
    for i in range(1, span):
        out = (out ^ (out >> np.uint64(31))) * _A + codes[i : n - span + 1 + i]
    if span < width:
        out += np.uint64(span)
    out = (out ^ (out >> np.uint64(29))) * _B
    out ^= out >> np.uint64(32)
    out.sort()
    fresh = np.empty(len(out), dtype=bool)
    fresh[0] = True
    np.not_equal(out[1:], out[:-1], out=fresh[1:])
    return out[fresh]


class MinMaxHash:
    """Signatures of 2 * permutations values, read as bands of ``rows`` values."""

    def __init__(self, permutations: int = PERMUTATIONS, rows: int = ROWS, seed: int = 3):
        if (2 * permutations) % rows:
            raise ValueError("2 * permutations must be a multiple of rows")
        draw = np.random.default_rng(seed)
        self.rows, self.bands = rows, 2 * permutations // rows
        self.factors = draw.integers(1, 2**63, permutations, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
        self.order = draw.permutation(2 * permutations)  # a band mixes minima and maxima of different permutations

    def signature(self, hashes: np.ndarray) -> np.ndarray:
        low = high = None
        for lo in range(0, len(hashes), 2048):
            block = np.multiply.outer(self.factors, hashes[lo : lo + 2048])
            a, b = block.min(axis=1), block.max(axis=1)
            low = a if low is None else np.minimum(low, a)
            high = b if high is None else np.maximum(high, b)
        return np.concatenate((low, high))[self.order]

    def band_keys(self, hashes: np.ndarray) -> np.ndarray:
        table = self.signature(hashes).reshape(self.bands, self.rows)
        out = np.arange(self.bands, dtype=np.uint64) * _C
        for column in table.T:
            out = (out ^ (out >> np.uint64(31))) * _A + column
        return (out ^ (out >> np.uint64(32))).view(np.int64)


def similar(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    """100 * intersection >= percent * union; an empty set is like nothing."""
    if not len(a) or not len(b) or 100 * min(len(a), len(b)) < percent * max(len(a), len(b)):
        return False
    both = len(np.intersect1d(a, b, assume_unique=True))
    return 100 * both >= percent * (len(a) + len(b) - both)


def _classes(docs: DataFrame, width: int, maker: MinMaxHash) -> DataFrame:
    """(doc_id, n_shingles, k1, k2, bands) per row; k1, k2 name the shingle set."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = _Words()
        for batch in batches:
            ids, counts, ones, twos, bands = batch["doc_id"], [], [], [], []
            for text in batch["text"]:
                hashes = shingle_hashes(text.as_py(), width, words)
                raw = hashes.tobytes()
                counts.append(len(hashes))
                ones.append(xxhash.xxh3_64_intdigest(raw) - 2**63)
                twos.append(xxhash.xxh64_intdigest(raw, 11) - 2**63)
                bands.append(maker.band_keys(hashes).tobytes() if len(hashes) else b"")
            yield pa.RecordBatch.from_arrays([ids, pa.array(counts, pa.int64()), pa.array(ones, pa.int64()), pa.array(twos, pa.int64()), pa.array(bands, pa.binary())], names=["doc_id", "n_shingles", "k1", "k2", "bands"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, n_shingles long, k1 long, k2 long, bands binary")


def _confirm(pairs: DataFrame, texts: DataFrame, width: int, percent: int) -> DataFrame:
    """The (a, b) of ``pairs`` (leader, member) whose full shingle sets are similar.

    A member's text moves to its leader, once per pair; the members of one leader are
    cut into SALTS pieces, each headed by a copy of the leader's text, and read as a
    stream: at most one leader's set is held.
    """
    salted = pairs.withColumn("salt", F.pmod(F.xxhash64("member"), F.lit(SALTS)).cast("int"))
    members = salted.join(texts, salted.member == texts.rep).select("leader", "salt", "member", "text")
    heads = salted.select("leader", "salt").distinct().join(texts, F.col("leader") == F.col("rep")).select("leader", "salt", F.lit(None).cast("long").alias("member"), "text")
    stream = members.unionByName(heads).repartition("leader", "salt").sortWithinPartitions("leader", "salt", F.col("member").asc_nulls_first())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, leader, held = _Words(), None, None
        for batch in batches:
            a, b = [], []
            for lead, member, text in zip(batch["leader"].to_pylist(), batch["member"].to_pylist(), batch["text"]):
                hashes = shingle_hashes(text.as_py(), width, words)
                if member is None:
                    leader, held = lead, hashes
                    continue
                if lead != leader:
                    raise RuntimeError("a member came before its leader")
                if similar(held, hashes, percent):
                    a.append(lead)
                    b.append(member)
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])

    return stream.select("leader", "member", "text").mapInArrow(run, "a long, b long")


def _salted(rows: DataFrame) -> DataFrame:
    """Rows of a hot key in SALTS cells."""
    return rows.withColumn("cell", F.pmod(F.xxhash64(F.lit(3), "rep"), F.lit(SALTS)).cast("int"))


def _each_salt(rows: DataFrame) -> DataFrame:
    """A row per cell: what the cells of a key are joined with, never by broadcast, since its
    size is only known before the copies are made."""
    return rows.withColumn("cell", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1)))).hint("merge")


def _confirm_rest(buckets: DataFrame, labels: DataFrame, texts: DataFrame, sizes: DataFrame, width: int, percent: int) -> DataFrame | None:
    """Links among the bucket mates that the leaders left in different components.

    In such a bucket every open pair has a straggler, a member outside the component
    that most members are in. Stragglers are gathered into blocks of about BLOCK, or of
    about BLOCK_SHINGLES shingles if these are fewer, by the main component of the largest bucket they straggle in. A bucket mate is sent once to each block it shares a
    bucket with, and counted there against the shingles of the whole block at once, so
    pairs are never rows. Blocks with many mates are split and their stragglers copied.
    """
    named = buckets.join(labels, buckets.rep == labels.id, "left").select("bucket", "rep", F.coalesce("component", "rep").alias("component"))
    shares = named.groupBy("bucket", "component").agg(F.count(F.lit(1)).alias("n"))
    mains = shares.groupBy("bucket").agg(F.count(F.lit(1)).alias("kinds"), F.sum("n").alias("n"), F.max(F.struct("n", "component")).alias("main")).where("kinds > 1")
    live = durable(named.join(mains.select("bucket", "n", F.col("main.component").alias("main")), "bucket"))
    if not live.limit(1).count():
        return None
    homes = live.where("component <> main").groupBy("rep").agg(F.max(F.struct("n", "main")).alias("home"))
    homes = homes.select("rep", F.col("home.main").alias("home")).join(sizes, "rep")
    crowd = homes.groupBy("home").agg(F.greatest(F.ceil(F.count(F.lit(1)) / F.lit(BLOCK)), F.ceil(F.sum("n_shingles") / F.lit(BLOCK_SHINGLES))).cast("long").alias("parts"))
    homes = _salted(homes).join(_each_salt(crowd), ["home", "cell"])
    homes = durable(homes.select("rep", F.xxhash64("home", F.pmod(F.xxhash64("rep"), F.col("parts"))).alias("block")))
    # buckets of near copies lead to the same blocks: a mate meets each set of blocks once
    where = live.where("component <> main").join(homes, "rep").select("bucket", "block").distinct()
    sets = durable(where.groupBy("bucket").agg(F.sort_array(F.collect_list("block")).alias("blocks")).withColumn("family", F.xxhash64("blocks")))
    met = _salted(live.select("bucket", "rep")).join(_each_salt(sets.select("bucket", "family")), ["bucket", "cell"]).select("family", "rep").distinct()
    blocks = sets.groupBy("family").agg(F.first("blocks").alias("blocks")).select("family", F.explode("blocks").alias("block"))
    mates = durable(_salted(met).join(_each_salt(blocks), ["family", "cell"]).select("block", "rep").distinct())
    loads = mates.groupBy("block").agg(F.ceil(F.count(F.lit(1)) / F.lit(4 * BLOCK)).cast("int").alias("salts"))
    members = _salted(mates).join(_each_salt(loads), ["block", "cell"]).select("block", F.pmod(F.xxhash64(F.lit(2), "rep"), F.col("salts")).cast("int").alias("salt"), F.lit(1).alias("role"), "rep")
    heads = homes.join(loads, "block").select("block", F.explode(F.sequence(F.lit(0), F.col("salts") - 1)).alias("salt"), F.lit(0).alias("role"), "rep")
    stream = members.unionByName(heads).join(texts, "rep").repartition("block", "salt").sortWithinPartitions("block", "salt", "role")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, here, ids, sets, index = _Words(), None, [], [], None
        for batch in batches:
            a, b = [], []
            for block, salt, role, rep, text in zip(batch["block"].to_pylist(), batch["salt"].to_pylist(), batch["role"].to_pylist(), batch["rep"].to_pylist(), batch["text"]):
                hashes = shingle_hashes(text.as_py(), width, words)
                if (block, salt) != here:
                    here, ids, sets, index = (block, salt), [], [], None
                if role == 0:
                    ids.append(rep)
                    sets.append(hashes)
                    continue
                if index is None:
                    index = _Overlaps(sets)
                for at in index.similar(hashes, percent):
                    if ids[at] != rep:
                        a.append(ids[at])
                        b.append(rep)
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])

    return durable(stream.select("block", "salt", "role", "rep", "text").mapInArrow(run, "a long, b long"))


class _Overlaps:
    """Intersection sizes of one set with many, by postings of their elements."""

    def __init__(self, sets: list[np.ndarray]):
        self.sizes = np.array([len(x) for x in sets], dtype=np.int64)
        every = np.concatenate(sets)
        owner = np.repeat(np.arange(len(sets)), self.sizes)
        order = np.argsort(every, kind="stable")
        every, self.owner = every[order], owner[order]
        fresh = np.flatnonzero(np.concatenate(([True], every[1:] != every[:-1])))
        self.keys, self.starts = every[fresh], np.append(fresh, len(every))

    def similar(self, hashes: np.ndarray, percent: int) -> np.ndarray:
        at = np.searchsorted(self.keys, hashes)
        at[at == len(self.keys)] = 0
        at = at[self.keys[at] == hashes]
        counts = self.starts[at + 1] - self.starts[at]
        total = int(counts.sum())
        if not total:
            return np.empty(0, dtype=np.int64)
        places = np.repeat(self.starts[at] - np.concatenate(([0], np.cumsum(counts)[:-1])), counts) + np.arange(total)
        both = np.bincount(self.owner[places], minlength=len(self.sizes))
        return np.flatnonzero(100 * both >= percent * (self.sizes + len(hashes) - both))


def near_duplicates(docs: DataFrame, width: int = 5, percent: int = 80, permutations: int = PERMUTATIONS, rows: int = ROWS) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) for every row of ``docs``.

    component_id is the smallest doc_id reachable over links, kept marks that document.
    Null, empty and wordless texts have no shingles and no links; repeated rows get the
    same answer each, and rows that share a doc_id share its component; a row without one
    takes the component of an equal document, or stays by itself; very long texts are
    read whole; an empty table gives an empty result; other columns are ignored.
    """
    require(docs, "doc_id", "text")
    maker = MinMaxHash(permutations, rows)
    rows_ = durable(_classes(docs, width, maker))
    shingled = rows_.where("n_shingles > 0 and doc_id is not null")
    reps = shingled.groupBy("k1", "k2").agg(F.min("doc_id").alias("rep"), F.min("n_shingles").alias("n_shingles"), F.min("bands").alias("bands"))
    reps = durable(reps)

    # members of a row's bucket: band keys of all representatives, kept where shared
    def explode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            width_ = maker.bands
            keys = np.frombuffer(b"".join(batch["bands"].to_pylist()), dtype=np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(batch["rep"].to_numpy(), width_)), pa.array(keys)], names=["rep", "bucket"])

    banded = reps.select("rep", "bands").mapInArrow(explode, "rep long, bucket long").distinct()
    shared = banded.groupBy("bucket").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("bucket")
    buckets = durable(banded.join(shared, "bucket"))
    texts = durable(docs.select(F.col("doc_id").cast("long").alias("rep"), "text").join(buckets.select("rep").distinct(), "rep", "left_semi"))

    # rows that share a doc_id are one document, whatever their texts: link their sets
    same_id = shingled.groupBy("doc_id").agg(F.min(F.struct("k1", "k2")).alias("x"), F.max(F.struct("k1", "k2")).alias("y")).where("x <> y").select("doc_id")
    twins = shingled.join(same_id, "doc_id", "left_semi").join(reps.select("k1", "k2", "rep"), ["k1", "k2"]).select(F.col("rep").alias("a"), F.col("doc_id").alias("b"))

    leaders = buckets.groupBy("bucket").agg(F.min("rep").alias("leader"))
    pairs = durable(buckets.join(leaders, "bucket").where("rep <> leader").select("leader", F.col("rep").alias("member")).distinct())
    links = durable(twins.where("a <> b").unionByName(_confirm(pairs, texts, width, percent)))
    labels = components(links)
    rest = _confirm_rest(buckets, labels, texts, reps.select("rep", "n_shingles"), width, percent)
    if rest is not None and rest.limit(1).count():
        labels = components(links.unionByName(rest))

    ends = reps.join(labels, reps.rep == labels.id, "left").select("k1", "k2", F.coalesce("component", "rep").alias("component_id"))
    out = rows_.drop("bands").join(ends, ["k1", "k2"], "left")
    return out.select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id")).withColumn("kept", F.col("doc_id").eqNullSafe(F.col("component_id")))


def drop_near_duplicates(docs: DataFrame, **options) -> DataFrame:
    """``docs`` without the documents whose component has a smaller doc_id."""
    (name,) = unused(docs, "gone")
    gone = near_duplicates(docs, **options).where("not kept").select(F.col("doc_id").alias(name))
    return docs.join(gone.distinct(), F.col("doc_id").cast("long") == F.col(name), "left_anti")
