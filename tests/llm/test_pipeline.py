import corpus_pipeline
import pyarrow.parquet as pq
from pyspark.sql import functions as F

from ladders.llm import quality
from test_operators import brute_lines, brute_near, check_packing


def test_pipeline_against_brute_force(spark, small):
    from ladders.llm import langid

    t = pq.read_table(f"{small}/documents.parquet").to_pydict()
    scorer = langid.Scorer(langid.fit(spark.read.parquet(f"{small}/documents.parquet")))
    docs = [(i, x) for i, x in zip(t["doc_id"], t["text"]) if x and (p := scorer.predict(x))[0] != "und" and p[1] >= 0.5]
    judge = quality.Judge(quality.Bands())
    docs = [(i, x) for i, x in docs if (c := quality.counts(x))[0] >= 50 and 100 * c[4] <= 50 * c[0] and judge.passes(x.encode())[0]]
    cut = brute_lines(docs)
    docs = [(i, cut[i]) for i, x in docs if cut[i] == x or cut[i].strip(" \t\n\v\f\r")]
    near = brute_near(docs, 5, 80)
    docs = [(i, x) for i, x in docs if near[i][1] == i]
    rows = corpus_pipeline.run(spark, small).collect()
    got, least = check_packing(rows, docs)
    assert got <= 1.02 * least + 1


def test_stages(spark, small):
    assert [n for n, _ in corpus_pipeline.STAGES] == ["language_id", "quality_rules", "line_dedup", "near_dedup", "best_fit_packing"]
    docs = spark.read.parquet(f"{small}/documents.parquet")
    for _, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, small)
        assert out.dtypes == docs.dtypes
    # odd rows and clashing names: nulls, empty, blank and very long texts, repeated rows
    long_ = "wörd other, third " * 9000
    rows = [(None, None), (1, None), (2, ""), (3, " \t\n"), (4, long_), (5, "same text here"), (5, "same text here"), (None, "alone of its kind"), (6, "\u2003\u2003")]
    odd = spark.createDataFrame(rows, "doc_id long, text string")
    odd = odd.select("doc_id", "text", *[F.lit(n).alias(n) for n in ("lines", "lost", "n_lines", "hash", "doc", "tie", "cuts", "gone", "bucket", "a b")], F.lit(None).cast("string").alias("lang"))
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, odd, small)
        kept = out.count()
        if name in ("language_id", "quality_rules"):
            assert kept == 0 and out.columns == odd.columns
        elif name == "line_dedup":
            assert kept == odd.count() and out.columns == odd.columns and all(r[n] == n for r in out.collect() for n in ("lost", "cuts", "a b"))
        elif name == "near_dedup":
            assert out.columns == odd.columns and kept == odd.count()
        else:
            assert out.select("doc_id").distinct().count() == odd.select("doc_id").distinct().count()
    empty = docs.where("doc_id < 0")
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, empty, small).count() == 0
