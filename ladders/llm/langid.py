"""Language identification by words first, then shorter and shorter character n-grams.

A known word adds its log frequency in each language. An unseen word is read through
its character n-grams: at each place the longest n-gram that training saw counts, and
what it lacks is tried one character shorter. Scores are averaged over a document's
words and turned into probabilities.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import require

#: Labelled rows per language that the model is fitted on (expected number; rows are
#: chosen by a hash of doc_id), and the words and n-grams it keeps of each language.
SAMPLE_ROWS, WORDS, GRAMS, LONGEST = 1000, 20_000, 20_000, 5
#: Rows of unseen words a worker remembers; it starts afresh beyond that.
REMEMBERED = 300_000
#: Words beyond these make a text's score no surer.
MOST_WORDS = 40
_EDGES = ".,;:!?()[]{}\"'`|*#$%&<>-_/\\=+~^@"


def tokens(text: str) -> Counter:
    """Lower-case words with a letter, without punctuation at their edges, and how often."""
    out: Counter = Counter()
    for raw, n in Counter(text.split()).items():
        word = raw.strip(_EDGES).lower()
        if word and (word.isalpha() or any(map(str.isalpha, word))):
            out[word] += n
    return out


@dataclass
class Model:
    """Per known word and n-gram a row of log frequencies, one column per language."""

    languages: list[str]
    words: dict[str, int] = field(default_factory=dict)
    word_rows: np.ndarray | None = None
    grams: dict[str, tuple[float, ...]] = field(default_factory=dict)

    def gram_scores(self, word: str) -> list[float]:
        """Backoff: the mean over places of the longest known n-gram's log frequencies."""
        padded, grams = f"^{word}$", self.grams
        total, places = [0.0] * len(self.languages), len(padded) - 1
        for at in range(places):
            for n in range(min(LONGEST, len(padded) - at), 0, -1):
                found = grams.get(padded[at : at + n])
                if found is not None:
                    share = n / LONGEST
                    for i, x in enumerate(found):
                        total[i] += x * share
                    break
        return [x / places for x in total]


class Scorer(dict):
    """Raw tokens to rows of scores; rows of unseen words are appended as they come."""

    def __init__(self, model: Model):
        super().__init__()
        self.model, self.known = model, len(model.words)
        base = model.word_rows if self.known else np.zeros((0, len(model.languages)))
        self.rows = np.vstack((base, np.zeros((REMEMBERED + 1, len(model.languages)))))
        self.used = self.known + 1  # the row after the known words is all zero
        self.weightless = self.known

    def __missing__(self, raw: str) -> int:
        word = raw.strip(_EDGES).lower()
        if not word or not (word.isalpha() or any(map(str.isalpha, word))):
            row = self.weightless
        else:
            row = self.model.words.get(word)
            if row is None:
                row = self.used
                self.rows[row] = self.model.gram_scores(word)
                self.used += 1
        self[raw] = row
        return row

    def predict(self, text: str | None) -> tuple[str, float]:
        """(language, probability); ('und', 0) without text or letters."""
        if not text or not self.model.languages:
            return "und", 0.0
        counted = Counter(text.split())
        if self.used + len(counted) >= len(self.rows):
            self.clear()
            self.used = self.known + 1
            if len(counted) >= REMEMBERED:  # one text of very many words
                self.rows = np.vstack((self.rows, np.zeros((len(counted), len(self.model.languages)))))
        rows = np.fromiter(map(self.__getitem__, counted), dtype=np.int64, count=len(counted))
        times = np.fromiter(counted.values(), dtype=np.float64, count=len(counted))
        weight = float(times[rows != self.weightless].sum())
        if not weight:
            return "und", 0.0
        mean = times @ self.rows[rows] / weight * min(weight, MOST_WORDS)
        chances = np.exp(mean - mean.max())
        best = int(chances.argmax())
        return self.model.languages[best], float(chances[best] / chances.sum())


def held_out(doc_id="doc_id"):
    """True for the documents that training never sees; a missing doc_id is not held out."""
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % 3 == 1, F.lit(False))


def _log_frequencies(counts: dict[str, Counter], languages: list[str], keep: int) -> dict[str, np.ndarray]:
    """Per item, log frequency by language minus the items' mean, for the most frequent."""
    kept = set()
    for language in languages:
        kept.update(x for x, n in counts[language].most_common(keep) if n > 1)
    totals = [sum(counts[language].values()) + len(kept) * 0.1 for language in languages]
    out = {}
    for item in kept:
        logs = np.array([math.log((counts[language][item] + 0.1) / total) for language, total in zip(languages, totals)])
        out[item] = logs - logs.mean()
    return out


def fit(docs: DataFrame, sample_rows: int = SAMPLE_ROWS, words: int = WORDS, grams: int = GRAMS) -> Model:
    """The model of the rows with a lang that are not held out.

    Per language about ``sample_rows`` rows are taken by a hash of doc_id, and their
    whole texts counted; this bound keeps the model's size apart from the input's. A
    table without such rows gives a model that answers 'und'.
    """
    require(docs, "doc_id", "text", "lang")
    labelled = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & ~held_out()).select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.col("lang").cast("string").alias("lang"))
    sizes = {r["lang"]: r["n"] for r in labelled.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).collect()}
    if not sizes:
        return Model([])
    share = F.create_map(*[F.lit(x) for lang, n in sizes.items() for x in (lang, min(1.0, sample_rows / n))])
    chosen = labelled.where(F.pmod(F.xxhash64(F.lit(23), "doc_id"), F.lit(1 << 20)) < share[F.col("lang")] * (1 << 20))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found: dict[str, Counter] = {}
        for batch in batches:
            for lang, text in zip(batch["lang"].to_pylist(), batch["text"]):
                found.setdefault(lang, Counter()).update(tokens(text.as_py()))
        rows = [(lang, w, n) for lang, c in found.items() for w, n in c.items()]
        yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.string()), pa.array([r[1] for r in rows], pa.string()), pa.array([r[2] for r in rows], pa.int64())], names=["lang", "word", "n"])

    table = chosen.select("lang", "text").mapInArrow(count, "lang string, word string, n long").groupBy("lang", "word").agg(F.sum("n").alias("n"))
    languages = sorted(sizes)
    by_word: dict[str, Counter] = {lang: Counter() for lang in languages}
    by_gram: dict[str, Counter] = {lang: Counter() for lang in languages}
    for batch in table.toArrow().to_batches():
        for lang, word, n in zip(batch["lang"].to_pylist(), batch["word"].to_pylist(), batch["n"].to_pylist()):
            by_word[lang][word] += n
            padded, of = f"^{word}$", by_gram[lang]
            for size in range(1, LONGEST + 1):
                for at in range(len(padded) - size + 1):
                    of[padded[at : at + size]] += 1
    rows = _log_frequencies(by_word, languages, words)
    table = np.array(list(rows.values())) if rows else None
    return Model(languages, {w: i for i, w in enumerate(rows)}, table, {g: tuple(v.tolist()) for g, v in _log_frequencies(by_gram, languages, grams).items()})


def predict(docs: DataFrame, model: Model) -> DataFrame:
    """(doc_id, held_out, lang_pred, score) per row, from the text alone.

    The score is the language's share of the exponentials of the mean word scores, which
    are scaled by the number of words up to MOST_WORDS, so that long texts do not all
    score 1. An n-gram's log frequency counts by its share of LONGEST, so that the n-grams
    that words back off to weigh less the shorter they are.

    Null, empty and letterless texts are 'und' with score 0; ties go to the first
    language by name; very long texts are read whole; repeated rows give repeated results;
    an empty table gives none; other columns are ignored.
    """
    require(docs, "doc_id", "text")
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = Scorer(sent.value)
        for batch in batches:
            found = [scorer.predict(t.as_py()) for t in batch["text"]]
            yield pa.RecordBatch.from_arrays([batch["doc_id"], batch["held_out"], pa.array([f[0] for f in found], pa.string()), pa.array([f[1] for f in found], pa.float64())], names=["doc_id", "held_out", "lang_pred", "score"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), held_out().alias("held_out"), "text")
    return rows.mapInArrow(run, "doc_id long, held_out boolean, lang_pred string, score double")


def keep_identified(docs: DataFrame, model: Model, least: float = 0.5) -> DataFrame:
    """``docs`` without the rows whose language is 'und' or less likely than ``least``."""
    require(docs, "text")
    sent = docs.sparkSession.sparkContext.broadcast(model)

    @F.pandas_udf("boolean")
    def known(texts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        scorer = Scorer(sent.value)
        for batch in texts:
            yield batch.map(lambda t: (f := scorer.predict(t))[0] != "und" and f[1] >= least)

    return docs.where(known("text"))
