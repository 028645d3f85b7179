"""Byte-level BPE encoding by overlapping chunks, and decoding.

A text is cut into chunks that overlap. Each chunk is pre-tokenised alone, so chunks of
one long text can run in different tasks. A pre-token pattern looks only ahead, so two
runs that share one boundary agree from there on: neighbouring chunks are stitched at
the first boundary both found inside the overlap. Where a run of one kind is longer
than the overlap there is none, and the text is read on from the last sure boundary.
The pieces are then encoded one by one, each distinct piece once per worker.
Decoding concatenates the raw bytes of the ids.

Long texts are pre-tokenised here and short ones by tiktoken, whose tables of letters,
numbers and white space may be of another Unicode version; ``leveller`` makes both agree.
"""

from __future__ import annotations

import base64
import hashlib
import re
from array import array
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import require

#: Fixed value: the pre-token pattern of byte-level BPE files.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
CHUNK, OVERLAP = 32_768, 512
#: Distinct words a worker remembers; it starts afresh beyond that.
REMEMBERED = 400_000


@lru_cache(maxsize=4)
def ranks_of(path: str) -> dict[bytes, int]:
    with open(path, "rb") as lines:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}


@lru_cache(maxsize=4)
def encoding_of(path: str, pattern: str):
    import tiktoken

    return tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=ranks_of(path), special_tokens={})


#: A letter, a number and a symbol that no pattern here names.
STAND_INS = {r"\p{L}": "\u00aa", r"\p{N}": "\u00b2", "": "\u00a4"}


@lru_cache(maxsize=1)
def _unlike() -> dict[int, str]:
    """Code points that tiktoken puts into another class, with a stand-in of its class."""
    import tiktoken

    every = "".join(map(chr, [*range(0xD800), *range(0xE000, 0x110000)]))
    octets = {bytes([i]): i for i in range(256)}
    out: dict[int, str] = {}
    for kind in (r"\p{L}", r"\p{N}"):
        theirs = tiktoken.Encoding("kind", pat_str=f"{kind}+", mergeable_ranks=octets, special_tokens={})
        here, there = set("".join(regex.findall(f"{kind}+", every))), set(bytes(theirs.encode_ordinary(every)).decode())
        out |= dict.fromkeys(map(ord, there - here), STAND_INS[kind])
        for c in here - there:
            out.setdefault(ord(c), STAND_INS[""])
    return out


@lru_cache(maxsize=1)
def leveller():
    """Texts to texts of the same length that ``regex`` cuts where tiktoken cuts the original."""
    unlike = _unlike()
    if not unlike:
        return lambda text: text
    at = np.array(sorted(unlike))
    starts, ends = at[np.diff(at, prepend=-2) > 1], at[np.diff(at, append=0x110001) > 1]
    found = re.compile("[" + "".join(f"{chr(a)}-{chr(b)}" for a, b in zip(starts, ends)) + "]")
    return lambda text: text if text.isascii() or not found.search(text) else text.translate(unlike)


def boundaries(pattern, text: str, lo: int, hi: int, end: int) -> list[int]:
    """Sure ends of pre-tokens of ``text[lo:hi]``, from ``lo`` on.

    A match that touches ``hi`` may change once more text is seen, as may the one
    before it when that ended for what follows; both are left out unless ``hi`` is
    the text's ``end``.
    """
    ends = [m.end() for m in pattern.finditer(text, lo, hi)]
    return ends if hi >= end else ends[:-2]


def stitched(pattern, text: str, chunk: int = CHUNK, overlap: int = OVERLAP, found: list[list[int]] | None = None) -> list[str]:
    """The pre-tokens of ``text``, from chunks that were read apart.

    ``found`` may hold the chunks' boundaries where other tasks have made them.
    """
    n = len(text)
    starts = range(0, n, chunk)
    level = leveller()(text)
    if found is None:
        found = [boundaries(pattern, level, lo, min(n, lo + chunk + overlap), n) for lo in starts]
    if not found:
        return []
    ends = list(found[0])
    for lo, new in zip(starts[1:], found[1:]):
        sure = ends[-1] if ends else 0
        if sure >= n:
            break
        known, fresh = set(new), None
        for place in range(len(ends) - 1, -1, -1):
            if ends[place] < lo:
                break
            if ends[place] in known:
                fresh = place
        if fresh is None:  # nothing resynchronised: read on alone from the last sure boundary
            hi = min(n, lo + chunk + overlap)
            more = boundaries(pattern, level, sure, hi, n)
            while not more and hi < n:
                hi = min(n, hi + (hi - sure))
                more = boundaries(pattern, level, sure, hi, n)
            ends += more
        else:
            meet = ends[fresh]
            ends[fresh + 1 :] = [e for e in new if e > meet]
    at, out = 0, []
    for end in ends:
        out.append(text[at:end])
        at = end
    return out


class _NotSure(Exception):
    """A space that is no sure pre-token boundary."""


class _Words(dict):
    """Word to the ids of a space and the word; what it lacks is found by ``of``."""

    def __init__(self, of):
        super().__init__()
        self.of = of

    def __missing__(self, word: str):
        found = self.of(word)
        self[word] = found
        return found


class PieceEncoder:
    """Texts to ids through remembered words.

    A single space between two characters that are not white space always starts a
    pre-token under ``PATTERN``, so a chunk is first cut there; any other pattern is
    refused. The words a batch of texts brings that are not known yet are encoded in one
    run and cut apart by their byte lengths; words with white space at an edge (Python's
    notion, which is wider than the pattern's) make no sure cut, and such texts are
    encoded whole, or by overlapping chunks if they are long. ``decimals`` keeps each word's ids as text as well. ``added`` are
    strings with an id of their own, which cut a text before anything else does.
    """

    def __init__(self, pattern, encoding, decimals: bool = False, added: dict[str, int] | None = None):
        if pattern.pattern != PATTERN:
            raise ValueError("words are cut at spaces, which is known to be right for one pattern only")
        self.pattern, self.decimals, self.added = pattern, decimals, added or {}
        self.cuts = regex.compile("|".join(map(regex.escape, sorted(self.added, key=len, reverse=True)))) if self.added else None
        self.run, self.single = encoding.encode_ordinary, encoding._core_bpe.encode_single_piece
        self.sizes = np.zeros(encoding.n_vocab, dtype=np.int64)
        for token, rank in encoding._mergeable_ranks.items():
            self.sizes[rank] = len(token)
        self.words, self.bare = _Words(self._word), _Words(self._piece)

    @staticmethod
    def _sure(word: str) -> bool:
        return bool(word) and not word[0].isspace() and not word[-1].isspace()

    def learn(self, texts: list[str]) -> None:
        """Encode the words that ``texts`` bring, together."""
        if len(self.words) > REMEMBERED:
            self.words.clear()
        fresh = set()
        for text in texts:
            fresh.update(text.split(" ")[1:])
        known = self.words
        fresh = [w for w in fresh if w not in known and self._sure(w)]
        if not fresh:
            return
        joined = " " + " ".join(fresh)
        ids = np.array(self.run(joined), dtype=np.uint32)
        reach = np.cumsum(np.fromiter(map(len, map(str.encode, fresh)), dtype=np.int64, count=len(fresh)) + 1)
        cuts = (np.searchsorted(np.cumsum(self.sizes[ids]), reach) + 1).tolist()
        raw, at = ids.tobytes(), 0
        if self.decimals:
            texts_ = list(map(str, ids.tolist()))
            for word, cut in zip(fresh, cuts):
                known[word] = (",".join(texts_[at:cut]), raw[4 * at : 4 * cut])
                at = cut
        else:
            for word, cut in zip(fresh, cuts):
                known[word] = raw[4 * at : 4 * cut]
                at = cut

    def _word(self, word: str):
        if not self._sure(word):
            raise _NotSure
        return self._kept(self.run(" " + word))

    def _kept(self, ids: list[int]):
        raw = array("I", ids).tobytes()
        return (",".join(map(str, ids)), raw) if self.decimals else raw

    def of_pieces(self, pieces: list[str]):
        """The ids of pre-tokens, in order."""
        known, bare = self.words.get, self.bare
        return self._joined([(known(p[1:]) if p[0] == " " else None) or bare[p] for p in pieces])

    def _piece(self, piece: str):
        """A pre-token that no remembered word stands for."""
        if len(self.bare) > REMEMBERED:
            self.bare.clear()
        return self._kept(self.single(piece.encode()))

    def _joined(self, found: list):
        return (",".join([f[0] for f in found]), b"".join([f[1] for f in found])) if self.decimals else b"".join(found)

    def encode(self, text: str, chunk: int = CHUNK, overlap: int = OVERLAP):
        """The ids of a whole text as 32-bit integers; with ``decimals``, (text, integers)."""
        if self.cuts is None or not self.cuts.search(text):
            return self._plain(text, chunk, overlap)
        found, at = [], 0
        for m in self.cuts.finditer(text):
            found += [self._plain(text[at : m.start()], chunk, overlap), self._kept([self.added[m.group()]])]
            at = m.end()
        found.append(self._plain(text[at:], chunk, overlap))
        return self._joined([f for f in found if f and f[0] != ""] if self.decimals else found)

    def _plain(self, text: str, chunk: int, overlap: int):
        words = text.split(" ")
        try:
            if len(words) > 1 and words[0][-1:].isspace():
                raise _NotSure
            known = self.words
            found = [known[w] for w in words[1:]]
        except _NotSure:
            if len(text) > chunk + overlap:
                return self.of_pieces(stitched(self.pattern, text, chunk, overlap))
            return self._kept(self.run(text))
        if words[0]:
            found.insert(0, self._kept(self.run(words[0])))
        return self._joined(found)

    def encode_all(self, texts: list[str], chunk: int = CHUNK, overlap: int = OVERLAP) -> Iterator:
        """The texts' ids, one after another, learning words some texts ahead."""
        for lo in range(0, len(texts), 64):
            part = texts[lo : lo + 64]
            self.learn(part)
            for text in part:
                yield self.encode(text, chunk, overlap)


def rank_encoder(path: str, pattern: str, decimals: bool = False) -> PieceEncoder:
    """By the ranks in ``path``."""
    return PieceEncoder(regex.compile(pattern), encoding_of(path, pattern), decimals)


class Decoder:
    """Ids to raw bytes: each id's bytes, put together."""

    def __init__(self, path: str):
        ranks = ranks_of(path)
        self.raw = np.full(max(ranks.values()) + 1, None, dtype=object)
        for token, rank in ranks.items():
            self.raw[rank] = token

    def decode(self, ids) -> bytes:
        return b"".join(self.raw[np.asarray(ids, dtype=np.int64)].tolist()) if len(ids) else b""


def encode(docs: DataFrame, path: str, pattern: str, text: str = "text", out: str = "ids", chunk: int = CHUNK, overlap: int = OVERLAP) -> DataFrame:
    """``docs`` with an array<int> column of ids; null and empty texts get no ids."""
    require(docs, text)

    @F.pandas_udf("array<int>")
    def ids(texts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        encoder = rank_encoder(path, pattern)
        for batch in texts:
            yield pd.Series([np.frombuffer(i, dtype=np.uint32).astype(np.int32) for i in encoder.encode_all(batch.tolist(), chunk, overlap)])

    return docs.withColumn(out, ids(F.coalesce(F.col(text), F.lit(""))))


def decode(rows: DataFrame, path: str, ids: str = "ids", out: str = "raw") -> DataFrame:
    """``rows`` with the ids' bytes; null ids give no bytes."""
    require(rows, ids)

    @F.pandas_udf("binary")
    def raw(columns: Iterator[pd.Series]) -> Iterator[pd.Series]:
        decoder = Decoder(path)
        for column in columns:
            yield column.map(decoder.decode)

    return rows.withColumn(out, raw(F.coalesce(ids, F.array().cast("array<int>"))))


ROUND_TRIP = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"


def _digest(doc: int, found: tuple[str, bytes], decoder: Decoder) -> tuple:
    ids = np.frombuffer(found[1], dtype=np.uint32)
    return doc, len(ids), hashlib.sha256(found[0].encode()).hexdigest(), hashlib.sha256(decoder.decode(ids)).hexdigest()


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    kinds = [pa.int64(), pa.int64(), pa.string(), pa.string()]
    return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], kinds[i]) for i in range(4)], names=[c.split()[0] for c in ROUND_TRIP.split(", ")])


def round_trip(docs: DataFrame, path: str, pattern: str, chunk: int = CHUNK, overlap: int = OVERLAP) -> DataFrame:
    """Ids and decoded bytes of every text, as digests; null texts count as empty.

    Texts of one chunk are encoded where they are read. The chunks of longer ones are
    dealt over all tasks, pre-tokenised there, and stitched and encoded text by text;
    only long texts are shuffled. Repeated rows give repeated results, an empty table
    gives none, other columns are ignored.
    """
    require(docs, "doc_id", "text")
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    long_ = F.length("text") > chunk + overlap

    def whole(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder, decoder = rank_encoder(path, pattern, True), Decoder(path)
        for batch in batches:
            found = encoder.encode_all(batch["text"].to_pylist(), chunk, overlap)
            yield _batch([_digest(d, f, decoder) for d, f in zip(batch["doc_id"].to_pylist(), found)])

    def pre_tokenise(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        compiled, level = regex.compile(pattern), leveller()
        for batch in batches:
            ends = [boundaries(compiled, level(t), 0, len(t), len(t) + 1 - last) for t, last in zip(batch["part"].to_pylist(), batch["last"].to_pylist())]
            yield pa.RecordBatch.from_arrays([*(batch[c] for c in ("doc_id", "copy", "place", "part")), pa.array(ends, pa.list_(pa.int32()))], names=["doc_id", "copy", "place", "part", "ends"])

    def coders(held=[]):
        if not held:
            held.append((rank_encoder(path, pattern, True), Decoder(path)))
        return held[0]

    def stitch(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts, found = [], []
        for batch in batches:
            for place, part, ends in zip(batch["place"].to_pylist(), batch["part"].to_pylist(), batch["ends"].to_pylist()):
                parts.append((place, part))
                found.append((place, [place * chunk + e for e in ends]))
        parts.sort()
        found.sort()
        text = "".join(p[:chunk] for _, p in parts)
        encoder, decoder = coders()
        pieces = stitched(encoder.pattern, text, chunk, overlap, [e for _, e in found])
        yield _batch([_digest(key[0].as_py(), encoder.of_pieces(pieces), decoder)])

    short = rows.where(~long_).mapInArrow(whole, ROUND_TRIP)
    cut = rows.where(long_).withColumn("copy", F.monotonically_increasing_id()).select(
        "doc_id", "copy", F.length("text").alias("n"), "text", F.explode(F.expr(f"sequence(0, cast((length(text) - 1) div {chunk} as int))")).alias("place")
    )
    cut = cut.select("doc_id", "copy", "place", F.expr(f"substring(text, place * {chunk} + 1, {chunk + overlap})").alias("part"), F.expr(f"cast(place * {chunk} + {chunk + overlap} >= n as int)").alias("last"))
    ends = cut.repartition("doc_id", "copy", "place").mapInArrow(pre_tokenise, "doc_id long, copy long, place int, part string, ends array<int>")
    long_rows = ends.groupBy("doc_id", "copy").applyInArrow(stitch, ROUND_TRIP)
    return short.unionByName(long_rows)
