"""Line deduplication by winnowing over line hashes, in DataFrame functions only.

Lines are weighed in words. From every line a window runs forward over the lines that
start within ``min_words`` words. The window's smallest line hash (the rightmost of equal
ones) is its fingerprint, and only the selected positions are kept: two documents that
share a run of lines of ``min_words`` words share a whole window of it and so select the
same line in both. Positions are joined on equal fingerprints. Documents without a joined
position are done; in the others a match is extended from each joined position to both
sides, by the forward and the backward windows that hold it, as far as another place has
the same lines. Every place but the first loses its window; windows that touch are one run.

A fingerprint that very many places share is never paired with itself: places are grouped
by the hash of their extended window and compared with the group's first place.

First is the smallest (doc_id, text hash, line). A deleted line always has an earlier
copy, and following copies back ends at one that stays.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import require, unused

MIN_WORDS = 50
#: Positions whose marks share one long integer.
MARKS = 64
#: Stands for no doc_id, and so comes before all others.
_NONE = -(2**63)


def _document():
    return Window.partitionBy("doc_id", "tie")


def _trimmed(line):
    return F.trim(F.translate(line, "\t\r\u000b\u000c", "    "))


def lines_of(docs: DataFrame) -> DataFrame:
    """(doc_id, tie, pos, words, h1, h2) of every line that has a word.

    ``tie`` tells texts under one doc_id apart.
    """
    doc = F.coalesce(F.col("doc_id").cast("long"), F.lit(_NONE))
    rows = docs.where(F.col("text").isNotNull()).select(doc.alias("doc_id"), F.xxhash64("text").alias("tie"), F.posexplode(F.split("text", "\n")).alias("pos", "line"))
    rows = rows.select("doc_id", "tie", "pos", _trimmed(F.col("line")).alias("line")).where("line <> ''")
    return rows.select("doc_id", "tie", "pos", F.regexp_count("line", F.lit("[^ ]+")).cast("long").alias("words"), F.xxhash64("line").alias("h1"), F.xxhash64(F.lit(5), "line").alias("h2"))


def spans_of(lines: DataFrame) -> DataFrame:
    """Lines with the words ``since`` which they start and ``upto`` which they reach.

    One shuffle, by document, which all later steps over documents keep; rows equal in
    doc_id and text count once.
    """
    order = _document().orderBy("pos")
    once = lines.withColumn("before", F.lag("pos").over(order)).where("before is null or before <> pos").drop("before")
    return once.withColumn("upto", F.sum("words").over(order.rowsBetween(Window.unboundedPreceding, 0))).withColumn("since", F.col("upto") - F.col("words"))


def fingerprints(spans: DataFrame, min_words: int) -> DataFrame:
    """(doc_id, tie, pos, h1, h2): the positions that some window of ``min_words`` words selects."""
    ahead = _document().orderBy("since").rangeBetween(0, min_words - 1)
    chosen = spans.select("doc_id", "tie", F.min(F.struct("h1", "h2", (-F.col("pos")).alias("back"))).over(ahead).alias("least"), F.sum("words").over(ahead).alias("held"))
    return chosen.where(F.col("held") >= min_words).select("doc_id", "tie", (-F.col("least.back")).alias("pos"), "least.h1", "least.h2").distinct()


def joined_positions(prints: DataFrame) -> DataFrame:
    """(doc_id, tie, marks): the positions whose fingerprint stands at two places or more, as bits."""
    met = prints.groupBy("h1", "h2").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("h1", "h2")
    places = prints.join(met, ["h1", "h2"], "left_semi")
    bits = places.groupBy("doc_id", "tie", F.expr(f"pos div {MARKS}").alias("block")).agg(F.expr(f"bit_or(shiftleft(1L, pos % {MARKS}))").alias("bits"))
    return bits.groupBy("doc_id", "tie").agg(F.map_from_entries(F.collect_list(F.struct("block", "bits"))).alias("marks"))


def windows_of(spans: DataFrame, joined: DataFrame, min_words: int) -> DataFrame:
    """(w1, w2, doc_id, tie, first, last): the windows, forward and backward, that hold a joined position."""
    marked = F.coalesce(F.col("marks")[F.expr(f"pos div {MARKS}").cast("long")], F.lit(0).cast("long"))
    near = spans.join(joined, ["doc_id", "tie"]).select("doc_id", "tie", "pos", "words", "h1", "h2", "upto", "since", marked.alias("bits"))
    line = F.struct("h1", "h2", "pos", "words", (F.expr(f"shiftright(bits, pos % {MARKS}) & 1") == 1).alias("met"))
    ahead = _document().orderBy("since").rangeBetween(0, min_words - 1)
    behind = _document().orderBy("upto").rangeBetween(-(min_words - 1), 0)
    both = near.select("doc_id", "tie", F.collect_list(line).over(ahead).alias("ahead"), F.collect_list(line).over(behind).alias("behind"))
    # a window of one line is the same both ways
    sides = F.when(F.size("behind") == 1, F.array("ahead")).otherwise(F.array("ahead", "behind"))
    each = both.select("doc_id", "tie", F.explode(sides).alias("w"))
    each = each.where(F.exists("w", lambda x: x.met) & (F.aggregate("w", F.lit(0).cast("long"), lambda n, x: n + x.words) >= min_words))
    return each.select(F.xxhash64(F.col("w.h1")).alias("w1"), F.xxhash64(F.col("w.h2")).alias("w2"), "doc_id", "tie", F.element_at("w", 1).pos.alias("first"), F.element_at("w", -1).pos.alias("last"))


def later_runs(docs: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """(doc_id, tie, first, last): the maximal runs of lines to delete."""
    spans = spans_of(lines_of(docs))
    held = windows_of(spans, joined_positions(fingerprints(spans, min_words)), min_words)
    origin = held.groupBy("w1", "w2").agg(F.min(F.struct("doc_id", "tie", "first")).alias("origin"), F.count(F.lit(1)).alias("n")).where("n > 1").drop("n")
    later = held.join(origin, ["w1", "w2"]).where(F.struct("doc_id", "tie", "first") > F.col("origin")).select("doc_id", "tie", "first", "last")
    order = _document().orderBy("first", "last")
    reach = later.withColumn("reach", F.max("last").over(order.rowsBetween(Window.unboundedPreceding, -1)))
    fresh = F.when(F.col("reach").isNull() | (F.col("first") > F.col("reach") + 1), 1).otherwise(0)
    runs = reach.withColumn("run", F.sum(fresh).over(order.rowsBetween(Window.unboundedPreceding, 0)))
    return runs.groupBy("doc_id", "tie", "run").agg(F.min("first").alias("first"), F.max("last").alias("last")).drop("run")


def drop_repeated_lines(docs: DataFrame, min_words: int = MIN_WORDS, counts: tuple[str, str] = ("n_lines", "n_removed_lines")) -> DataFrame:
    """``docs`` with later repeated runs cut from text, plus n_lines and n_removed_lines, or
    whatever ``counts`` calls them; input columns of these two names give way.

    Null texts stay null and lose nothing; empty texts have one line and lose nothing; a
    very long text is read whole, its lines as rows; equal windows are ordered by (doc_id,
    text hash, line), so ties cannot be; blank lines inside a run go with it; rows that share doc_id and text count as one
    document and each get its result; rows without a doc_id come first and lose nothing; an
    empty table gives none. Columns of the input
    keep their names and order.
    """
    require(docs, "doc_id", "text")
    cut, doc, tie, key = unused(docs, "cuts", "doc", "tie", "hash")
    cuts = later_runs(docs, min_words).groupBy("doc_id", "tie").agg(F.collect_list(F.struct("first", "last")).alias(cut))
    cuts = cuts.select(F.col("doc_id").alias(doc), F.col("tie").alias(tie), cut)
    keyed = docs.withColumn(key, F.xxhash64("text"))
    joined = keyed.join(cuts, (F.col("doc_id").cast("long") == F.col(doc)) & (F.col(key) == F.col(tie)), "left")
    lines = F.split("text", "\n")
    left = F.filter(lines, lambda line, at: ~F.exists(cut, lambda c: at.between(c.first, c.last)))
    kept = F.when(F.col(cut).isNull(), F.col("text")).otherwise(F.array_join(left, "\n"))
    lost = F.coalesce(F.aggregate(cut, F.lit(0), lambda n, c: n + c["last"] - c["first"] + 1), F.lit(0))
    return joined.select(*[kept.alias("text") if c == "text" else F.col(f"`{c}`") for c in docs.columns if c not in counts], F.coalesce(F.size(lines), F.lit(0)).alias(counts[0]), lost.cast("int").alias(counts[1]))
