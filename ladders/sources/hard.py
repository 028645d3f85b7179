"""Generators of provably hard inputs, and the bit-index game they are played in.

The first player turns bits into a stream prefix and hands over the summary's state; the
second knows an index j, appends a suffix, and must tell bit j from the answer.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..functions import prep


def event_bits(spark: SparkSession, sf_dir: str, n: int) -> DataFrame:
    """(i, bit) for i = 1..n: is event i - 1 above 100?"""
    rows = spark.read.parquet(f"{sf_dir}/events.parquet").where(F.col("event_id") < n)
    return rows.select((F.col("event_id") + 1).alias("i"), (F.col("value") > 100).alias("bit"))


def class_bits(spark: SparkSession, sf_dir: str, n: int) -> DataFrame:
    """(i, bit) for i = 1..n: is the largest amount in cents of all events of class i, by id modulo n, odd?"""
    rows = prep.events_series(spark, sf_dir).groupBy((F.pmod("pos", F.lit(n)) + 1).alias("i"))
    return rows.agg((F.pmod(F.max("x"), F.lit(2)) == 1).alias("bit"))


def mask_of(bits: DataFrame) -> int:
    """The set bits as the data source's option; it has 64."""
    return sum(1 << (r["i"] - 1) for r in bits.where("bit").collect())


def hard_hist_two(bits: DataFrame, j: int, n: int) -> DataFrame:
    """(pos, x): 0, then n + i for every set bit, then 2(n + j). Two buckets err by at
    least (n + j)/2 if bit j is set and by at most (n + j - 1)/2 if not."""
    spark = bits.sparkSession
    ends = spark.createDataFrame([(0, 0), (n + 1, 2 * (n + j))], "pos long, x long")
    return ends.unionByName(bits.where("bit").select(F.col("i").cast("long").alias("pos"), (F.col("i") + n).cast("long").alias("x")))


def primes_between(spark: SparkSession, low: int, high: int, among: DataFrame | None = None) -> DataFrame:
    """(p) primes in [low, high), all or those ``among`` (p), by removing every product of two factors."""
    numbers = spark.range(low, high).withColumnRenamed("id", "p") if among is None else among.where(F.col("p").between(low, high - 1)).distinct()
    factors = spark.range(2, int(high**0.5) + 1).withColumnRenamed("id", "f")
    products = factors.select(F.explode(F.sequence(F.col("f") * F.greatest(F.col("f"), F.ceil(F.lit(low) / F.col("f"))), F.greatest(F.lit(high), F.col("f") * F.greatest(F.col("f"), F.ceil(F.lit(low) / F.col("f")))), F.col("f"))).alias("p"))
    return numbers.where("p > 1").join(products.distinct(), "p", "left_anti")


def multiples(spark: SparkSession, t: int, r: int) -> DataFrame:
    """(p, u): the multiples u < 2rt of every prime p in [t, 2t)."""
    p = primes_between(spark, t, 2 * t)
    return p.select("p", F.explode(F.sequence(F.col("p"), F.lit(2 * r * t - 1), F.col("p"))).alias("u"))


def many_values(bits: set[int], place: int, r: int, listed: list[tuple[int, int]]) -> list[int]:
    """Values in quarters, rising: multiples of primes, spread by 1/2 or 1/4 after their bit.

    Element number ``place`` (from 1, by value) is the one asked for; the suffix goes on
    with the multiples of its prime and closes at 2r times it.
    """
    out = [1]
    for i, (u, _) in enumerate(listed, 1):
        wide = 1 if i in bits else 2
        out += [4 * u - wide, 4 * u + wide]
    m, top = listed[place - 1][1], listed[-1][0]
    out += [v for u in range(m, 2 * r * m, m) if u > top for v in (4 * u - 1, 4 * u + 1)]
    return sorted([*out, 4 * 2 * r * m - 1])


def hard_hist_many(bits: DataFrame, place: int, t: int, r: int, listed: list[tuple[int, int]] | None = None) -> DataFrame:
    """(pos, x4): the values of ``many_values`` as a series; its size follows t and r alone."""
    listed = listed or sorted((row["u"], row["p"]) for row in multiples(bits.sparkSession, t, r).collect())
    set_bits = {row["i"] for row in bits.where("bit").collect()}
    return bits.sparkSession.createDataFrame(list(enumerate(many_values(set_bits, place, r, listed))), "pos long, x4 long")


def grid_columns(n: int) -> int:
    """Columns r of the K-center grid that n events play: the digits of n, 3 at least.

    With r < 3 the first half's 4r^2 points are at most the K = 9r centers: a run keeps
    them all, no column is sparse and there is no second half.
    """
    return max(3, len(str(n)))


def grid_points(r: int, j: int, sparse: set[int] | None = None) -> tuple[list[str], list[str], list[str]]:
    """Names of the first half of the K-center grid, of the second half in the ``sparse``
    columns (all of them by default), and of the special points for row ``j``; t = 8r."""
    t, columns = 8 * r, range(1, r + 1)
    first = [f"p{u}_{v}" for u in range(1, t // 2 + 1) for v in columns]
    second = [f"p{u}_{v}" for u in range(t // 2 + 1, t + 1) for v in columns if sparse is None or v in sparse]
    special = [f"a{i}" for i in columns] + [f"b{g}" for g in range(j + 1, t + 1)] + [f"f{f}" for f in range(1, j + 1)]
    return first, second, special


def grid_edges(r: int, j: int, remembered: set[str] | None = None, sparse: set[int] | None = None) -> tuple[list[str], dict[tuple[str, str], float]]:
    """Points and distances of the K-center grid: rows u = 1..t, columns v = 1..r, t = 8r.

    Points of one row are 3/2 apart, of one column 3/2 + u/(2t), all others 9/4; a_v is
    near column v up to row j, b_g near row g > j, and j points are far from all. With
    ``remembered``, distances between the second half and the points of the first half
    that an algorithm forgot are left to the shortest paths.
    """
    t = 8 * r
    first, second, special = grid_points(r, j, sparse)
    place = {p: tuple(map(int, p[1:].split("_"))) for p in first + second}
    edges: dict[tuple[str, str], float] = {}
    for x, p in enumerate(place):
        for q in list(place)[:x]:
            (u, v), (g, h) = place[p], place[q]
            if remembered is None or u <= t // 2 or g > t // 2 or q in remembered:
                edges[p, q] = 1.5 if u == g else 1.5 + max(u, g) / (2 * t) if v == h else 2.25
    for p, (u, v) in place.items():
        for i in range(1, r + 1):
            edges[f"a{i}", p] = 2.25 if i != v else 0.75 + j / (4 * t) if u <= j else 1.5 + u / (2 * t)
        for g in range(j + 1, t + 1):
            edges[f"b{g}", p] = 0.75 if u == g else 2.25
    far = [p for p in special if p[0] == "f"]
    for x, f in enumerate(far):
        for p in [*place, *(s for s in special if s[0] != "f"), *far[:x]]:
            edges[f, p] = 10.0
    return [*first, *second, *special], edges


def one_center(bits: DataFrame, asked: DataFrame) -> DataFrame:
    """(j, a, b, d) for every asked j: unit distances among the set bits' points; the last point
    is at 2 from all but point j. The best single center has radius 1 iff bit j is set."""
    p = bits.where("bit").select(F.col("i").alias("a"))
    unit = p.join(p.select(F.col("a").alias("b")), F.col("a") < F.col("b")).crossJoin(asked).select("j", "a", "b", F.lit(1).alias("d"))
    last = p.crossJoin(asked).select("j", F.lit(0).cast("long").alias("a"), F.col("a").alias("b"), F.when(F.col("a") == F.col("j"), 1).otherwise(2).alias("d"))
    return unit.unionByName(last)


def index_game(prefix: list, suffix: list, start: Callable[[], object], feed: Callable[[object, list], None], answer: Callable[[object], float], threshold: float, dump: Callable[[object], bytes], revive: Callable[[bytes], object]) -> tuple[bool, int]:
    """(decided bit, state bytes): the state alone crosses from prefix to suffix."""
    first = start()
    feed(first, prefix)
    state = dump(first)
    second = revive(state)
    feed(second, suffix)
    return answer(second) >= threshold, len(state)


class HardInstance(DataSource):
    """``spark.read.format('hard_instance')`` with option kind.

    'two': (pos, x) of n bits, of which ``mask`` has the set ones, and j. 'many': (pos, x)
    in quarters for t, r, the asked place and a mask. 'grid': (a, b, d), the distances of
    the K-center grid for r and row j. 'one': (a, b, d), unit distances of n points for j.
    """

    @classmethod
    def name(cls) -> str:
        return "hard_instance"

    def schema(self) -> str:
        return "a string, b string, d double" if self.options.get("kind", "two") in ("grid", "one") else "pos long, x long"

    def reader(self, schema) -> DataSourceReader:
        return _HardReader(self.options)


class _HardReader(DataSourceReader):
    def __init__(self, options):
        self.kind = options.get("kind", "two")
        if self.kind not in ("two", "many", "grid", "one"):
            raise ValueError("kind is 'two', 'many', 'grid' or 'one'")
        self.number = {k: int(options.get(k, d)) for k, d in (("n", 0), ("j", 1), ("mask", -1), ("t", 11), ("r", 2), ("place", 1), ("partitions", 4))}

    def partitions(self):
        n = self.number["n"]
        if self.kind != "two":
            return [InputPartition((1, n))]
        step = max(1, -(-n // self.number["partitions"]))
        return [InputPartition((lo, min(n, lo + step - 1))) for lo in range(1, n + 1, step)]

    def _set(self, i: int) -> bool:
        return bool(self.number["mask"] >> ((i - 1) % 64) & 1)

    def read(self, partition):
        lo, hi = partition.value
        n, j, t, r = (self.number[k] for k in ("n", "j", "t", "r"))
        if self.kind == "grid":
            yield from ((a, b, d) for (a, b), d in grid_edges(r, j)[1].items())
        elif self.kind == "one":
            points = [i for i in range(1, n + 1) if self._set(i)]
            yield from ((str(a), str(b), 1.0) for a in points for b in points if a < b)
            yield from (("0", str(a), 1.0 if a == j else 2.0) for a in points)
        elif self.kind == "many":
            primes = [p for p in range(t, 2 * t) if all(p % f for f in range(2, int(p**0.5) + 1))]
            listed = sorted((u, p) for p in primes for u in range(p, 2 * r * t, p))
            yield from enumerate(many_values({i for i in range(1, len(listed) + 1) if self._set(i)}, self.number["place"], r, listed))
        else:
            if lo == 1:
                yield 0, 0
            for i in range(lo, hi + 1):
                if self._set(i):
                    yield i, n + i
            if hi == n:
                yield n + 1, 2 * (n + j)
