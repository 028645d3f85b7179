"""Each operator against a brute-force version, and its defined results in odd cases."""

import hashlib
import random
import zlib
from collections import Counter, defaultdict

import numpy as np
import pyarrow.parquet as pq
from ladders import _tokenizer_assets
import pytest
import regex
import tiktoken
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from ladders.llm import bpe, common, html_extract, langid, line_dedup, near_dedup, order_minhash, packing, quality, sharding, warc
from ladders.llm.components import components

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, rep long, bucket string, block int, size string"
LONG = "wörd other, third " * 9000
PAGES = "page_id long, url string, html string, key string, first long"


@pytest.fixture(scope="module")
def docs(small):
    t = pq.read_table(f"{small}/documents.parquet").to_pydict()
    return list(zip(t["doc_id"], t["text"]))


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empty and blank texts, one very long text, ties, repeated rows, clashing columns."""
    texts = [None, "", " \n\t ", LONG, "same text here", "same text here", "x", "Ünï 😀", "a\u0000b", "1234 !!"]
    rows = [(i, t, "en" if i % 2 else None, None, None, 7, "b", None, "s") for i, t in enumerate(texts)]
    return spark.createDataFrame(rows + [rows[4], rows[1], (11, "tail", None, "s", 4, 0, "", 1, ""), (None, "same text here", None, None, None, None, None, None, None), (None, "alone of its kind", None, None, None, None, None, None, None)], SCHEMA)


@pytest.fixture(scope="module")
def nothing(odd):
    return odd.where("doc_id < -1")


def frame(spark, docs):
    return spark.createDataFrame(docs, "doc_id long, text string")


# 1 ---------------------------------------------------------------------------------------


def brute_fingerprint(text, maker):
    grams = maker.grams(text).tolist()
    seen, base = Counter(), []
    for g in grams:
        base.append(int(order_minhash._mixed(np.array([g], dtype=np.uint64) + np.array([seen[g]], dtype=np.uint64) * order_minhash._ODD)[0]))
        seen[g] += 1
    out = b""
    for f in maker.factors.tolist():
        ranked = sorted(range(len(grams)), key=lambda i: ((base[i] * f) % 2**64, i))[: maker.tuple_size]
        h = np.zeros(1, dtype=np.uint64)
        for i in sorted(ranked):
            h = order_minhash._mixed(h * order_minhash._ODD + np.uint64(grams[i]))
        out += (h >> np.uint64(32)).astype(">u4").tobytes()
    return out.hex()


def test_order_minhash(spark, docs, odd, nothing):
    maker = order_minhash.OrderMinHash()
    for text in [d[1] for d in docs[:6]] + ["a", "aaaaaaaaaaaaaaaaaaaaaa", "abcdefgh", "abcdefghi", "ab" * 6000]:
        assert maker.fingerprint(text) == brute_fingerprint(text, maker)
    got = {r["doc_id"]: r for r in order_minhash.edit_report(frame(spark, docs)).collect()}
    ordered = sorted(docs)
    for (i, text), (_, other) in zip(ordered, ordered[1:] + ordered[:1]):
        q = len(text) // 4
        changed = text[: len(text) - q] + other[:q]
        r = got[i]
        assert (r["n_chars"], r["edited_sha256"]) == (len(text), hashlib.sha256(changed.encode()).hexdigest())
        assert r["fingerprint"] == maker.fingerprint(text) and r["edited_fingerprint"] == maker.fingerprint(changed)
        assert r["near_next"] == order_minhash.likeness(maker.fingerprint(text), maker.fingerprint(other))
    assert np.mean([r["near_edited"] for r in got.values()]) > 0.3 > 0.2 > np.mean([r["near_next"] for r in got.values()])
    rows = order_minhash.edit_report(odd).collect()
    assert len(rows) == odd.count() and all(r["fingerprint"] == "" for r in rows if r["n_chars"] == 0)
    assert order_minhash.edit_report(nothing).count() == 0
    sparse = frame(spark, [(10**12, "one two three"), (5, "four"), (900_000, "five")])
    assert sorted((r["doc_id"], r["next_text"]) for r in order_minhash.with_next(sparse).collect()) == [(5, "five"), (900_000, "one two three"), (10**12, "four")]
    # reordering k-mers hurts, which sets of k-mers would not notice
    a, b = "".join(map(chr, range(97, 123))) * 4, "".join(map(chr, range(200, 400)))
    assert order_minhash.likeness(maker.fingerprint(a + b), maker.fingerprint(b + a)) < 0.8


# 2 ---------------------------------------------------------------------------------------


def brute_lines(docs, least=50):
    """Text after deleting every run of at least ``least`` words that stands earlier."""
    lines = {i: [x.strip(" \t\r\v\f") for x in t.split("\n")] for i, t in docs if t is not None}
    spots = defaultdict(list)
    for i in sorted(lines):
        kept = [(p, x) for p, x in enumerate(lines[i]) if x]
        for a in range(len(kept)):
            words = 0
            for b in range(a, len(kept)):
                words += len(kept[b][1].split())
                if words >= least:
                    spots[tuple(x for _, x in kept[a : b + 1])].append((i, kept[a][0], kept[b][0]))
                if b - a > 40:
                    break
    gone = defaultdict(set)
    for places in spots.values():
        for i, a, b in sorted(places)[1:]:
            gone[i].update(range(a, b + 1))
    return {i: "\n".join(x for p, x in enumerate(t.split("\n")) if p not in gone[i]) for i, t in docs if t is not None}


def test_line_dedup(spark, docs, odd, nothing):
    rng = random.Random(3)
    bank = [" ".join(rng.choice("abcdefghij") * 3 for _ in range(n)) for n in (60, 20, 20, 25, 3, 10, 55)]
    made = [(1000 + i, "\n".join(rng.choice(bank + ["", f"own {i} {rng.random()}"]) for _ in range(rng.randrange(1, 12)))) for i in range(120)]
    want = brute_lines(docs + made)
    rows = line_dedup.drop_repeated_lines(frame(spark, docs + made)).collect()
    assert {r["doc_id"]: r["text"] for r in rows} == want
    assert sum(r["n_removed_lines"] for r in rows) > 50
    out = line_dedup.drop_repeated_lines(odd).collect()
    assert len(out) == odd.count() and Counter(r["text"] for r in out if r["text"] != LONG) == Counter(r["text"] for r in odd.collect() if r["text"] != LONG)
    assert line_dedup.drop_repeated_lines(nothing).count() == 0
    # internal names are free for the input's own columns
    names = ["doc_id", "text", "_hash", "hash", "doc", "_doc", "tie", "cuts", "_cuts", "n_lines", "pos"]
    clash = frame(spark, docs + made).select("doc_id", "text", *[F.lit(n).alias(n) for n in names[2:]])
    out = line_dedup.drop_repeated_lines(clash)
    assert out.columns == [n for n in names if n != "n_lines"] + ["n_lines", "n_removed_lines"]
    rows = out.collect()
    assert {r["doc_id"]: r["text"] for r in rows} == want and all(r[n] == n for r in rows for n in names[2:] if n != "n_lines")
    plan = line_dedup.drop_repeated_lines(frame(spark, docs))._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan


def brute_prints(text, least):
    """Positions that winnowing selects: the least of each window, the rightmost of equal ones."""
    lines = [(p, x.strip(" \t\r\v\f")) for p, x in enumerate(text.split("\n")) if x.strip(" \t\r\v\f")]
    got, windows = set(), 0
    for a in range(len(lines)):
        words, b = 0, a
        while b < len(lines) and words < least:
            words, b = words + len(lines[b][1].split()), b + 1
        if words >= least:
            windows += 1
            got.add(max(range(a, b), key=lambda i: (lines[i][1] == min(x for _, x in lines[a:b]), i)))
    return {lines[i][0] for i in got}, windows


def test_winnowing_thins(spark):
    rng = random.Random(4)
    own = ["\n".join(" ".join(f"w{rng.randrange(10**6)}" for _ in range(rng.randrange(1, 9))) for _ in range(400)) for _ in range(3)]
    own[1] += "\n" + "\n".join(own[0].split("\n")[100:130])
    spans = line_dedup.spans_of(line_dedup.lines_of(frame(spark, list(enumerate(own)))))
    prints = line_dedup.fingerprints(spans, 50)
    got = Counter(r["doc_id"] for r in prints.collect())
    assert prints.count() == prints.select("doc_id", "pos").distinct().count()
    for i, text in enumerate(own):
        some, windows = brute_prints(text, 50)  # another order of lines, of the same density
        assert got[i] < windows / 3 and abs(got[i] - len(some)) < windows / 10
    joined = line_dedup.joined_positions(prints)
    met = sum(bin(b & (2**64 - 1)).count("1") for r in joined.collect() for b in r["marks"].values())
    assert {r["doc_id"] for r in joined.collect()} == {0, 1} and 0 < met < 30
    # windows are made only of documents with a joined position, and only around it
    assert line_dedup.windows_of(spans, joined, 50).count() < 250
    # a selected position is in every window: equal lines far apart select the rightmost
    same = line_dedup.spans_of(line_dedup.lines_of(frame(spark, [(1, "\n".join(["a b c d e"] * 30))])))
    assert sorted(r["pos"] for r in line_dedup.fingerprints(same, 50).collect()) == list(range(9, 30))
    assert line_dedup.fingerprints(spans, 10**6).count() == 0


# 3 ---------------------------------------------------------------------------------------


def test_deal_is_longest_processing_time():
    rng = random.Random(5)
    for _ in range(50):
        table = sorted({rng.randrange(1, 300): rng.choice([1, 2, 40, 500]) for _ in range(rng.randrange(1, 20))}.items(), reverse=True)
        dealt, loads = sharding.deal(table, 7)
        want = [0] * 7
        for size, count in table:
            for _ in range(count):
                want[want.index(min(want))] += size
        assert sorted(want) == sorted(loads)
        assert all(sum(got) == n for got, (_, n) in zip(dealt, table))


def test_sharding(spark, docs, odd, nothing):
    made = docs + [(5000 + i, "copy of one") for i in range(60)] + [(6000, None), (6001, "")]
    rows = sharding.shards(frame(spark, made)).collect()
    assert len(rows) == len(made)
    texts, loads, slots, home = dict(made), Counter(), defaultdict(list), defaultdict(set)
    for r in rows:
        raw = (texts[r["doc_id"]] or "").encode()
        assert (r["size"], r["text_crc32"]) == (len(raw) + 1, zlib.crc32(raw))
        loads[r["shard"]] += r["size"]
        slots[r["shard"]].append(r["slot"])
        home[raw].add(r["shard"])
    assert all(len(s) == 1 for s in home.values()) and all(sorted(s) == list(range(len(s))) for s in slots.values())
    largest = max(Counter(t or "" for _, t in made).items(), key=lambda x: x[1] * len(x[0].encode()))
    assert max(loads.values()) - min(loads.values()) <= largest[1] * (len(largest[0].encode()) + 1)
    assert sharding.shards(odd).count() == odd.count() and sharding.shards(nothing).count() == 0


# 4 ---------------------------------------------------------------------------------------


def test_quality_counts_and_bands(spark, docs, odd, nothing):
    for _, text in docs[:80] + [(0, ""), (0, "a b c a b c"), (0, "x\n\n x\nx")]:
        words = regex.findall(r"[^\x20\x09-\x0D]+", text)
        w3 = Counter(tuple(words[i : i + 3]) for i in range(len(words) - 2))
        marked = {j for i in range(len(words) - 2) if w3[tuple(words[i : i + 3])] > 1 for j in (i, i + 1, i + 2)}
        lines = [x for x in text.split("\n") if regex.search(r"[^\x20\x09-\x0D]", x)]
        want = (len(words), sum(map(len, words)), len(regex.findall(r"[#*$%&|<>]", text)), len(lines) - len(set(lines)), len(marked))
        assert quality.counts(text) == want
    rows = {r["doc_id"]: r for r in quality.quality(frame(spark, docs)).collect()}
    assert set(r["doc_id"] for r in quality.keep_good(frame(spark, docs)).collect()) == {i for i, r in rows.items() if r["kept"]}
    judge = quality.Judge(quality.Bands())
    prose = max((t for _, t in docs), key=len)
    assert not judge.passes(b"all work and no play makes a dull text " * 300)[0]
    noise = random.Random(1).randbytes(9000)
    assert not judge.passes(noise)[0] and not judge.passes(b"")[0] and judge.ratio(prose.encode()) > 1
    out = quality.quality(odd).collect()
    assert len(out) == odd.count() and not any(r["kept"] for r in out)
    assert quality.quality(nothing).count() == 0 and quality.keep_good(odd).columns == odd.columns
    bands = quality.Bands()
    assert bands.limits(10) == bands.whole[0][1:] and bands.limits(10**8) == bands.whole[-1][1:] and bands.limits(1024) == bands.whole[2][1:]


def brute_verdict(text, bands):
    """Kept or not, from the rules as they are stated."""
    import zstandard

    raw = (text or "").encode()
    words = regex.findall(rb"[^\x20\x09-\x0D]+", raw)
    w3 = Counter(tuple(words[i : i + 3]) for i in range(len(words) - 2))
    again = {j for i in range(len(words) - 2) if w3[tuple(words[i : i + 3])] > 1 for j in (i, i + 1, i + 2)}
    if len(words) < 50 or 100 * len(again) > 50 * len(words):
        return False
    ratio = lambda part: len(part) / len(zstandard.ZstdCompressor(level=bands.level).compress(part))
    sizes, least, most = zip(*bands.whole)
    place = np.interp(np.log(len(raw)), np.log(sizes), range(len(sizes)))
    low, high = np.interp(place, range(len(sizes)), least), np.interp(place, range(len(sizes)), most)
    ends = list(range(bands.chunk_bytes, len(raw) + 1, bands.chunk_bytes))
    if ends and ends[-1] < len(raw):
        ends.append(len(raw))
    outside = [not bands.chunk_least <= ratio(raw[e - bands.chunk_bytes : e]) <= bands.chunk_most for e in ends]
    return bool(low <= ratio(raw) <= high and sum(outside) <= bands.chunk_share * len(outside))


def test_verdicts_against_brute_force(spark, small):
    docs = [(r["doc_id"], r["text"]) for r in spark.read.parquet(small.replace("0.001", "0.01") + "/documents.parquet").select("doc_id", "text").collect()]
    got = {r["doc_id"]: r["kept"] for r in quality.quality(frame(spark, docs)).collect()}
    assert got == {i: brute_verdict(t, quality.Bands()) for i, t in docs} and 0 < sum(got.values()) < len(got)


def test_every_byte_lies_in_a_chunk(docs):
    judge = quality.Judge(quality.Bands())
    good = next(raw for _, t in docs if len(raw := t.encode()[:4096]) == 4096 and judge.passes(raw)[2] == 0)
    assert judge.passes(good[:2048] + b"a" * 2047)[2] == 0.5
    assert judge.passes(good[:2048])[2] == 0 and judge.passes(b"a" * 2047)[2] == 0
    assert judge.passes(good + random.Random(2).randbytes(2047))[2] == 1 / 3


def test_labelled_good_prose_is_kept(spark, small):
    labels = spark.read.parquet(f"{small}/labels.parquet")
    docs = spark.read.parquet(f"{small}/documents.parquet")
    rows = quality.quality(docs).where("not base_failed").join(labels, "doc_id").groupBy("quality").agg(F.avg(F.col("kept").cast("double")).alias("kept")).collect()
    kept = {r["quality"]: r["kept"] for r in rows}
    assert kept[1] == 1.0 and kept.get(0, 0.0) < 0.7


# 5 ---------------------------------------------------------------------------------------


def test_language(spark, small, odd, nothing):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    model = langid.fit(docs)
    rows = langid.predict(docs, model).join(docs.select("doc_id", "lang"), "doc_id").where("held_out").collect()
    assert {r["doc_id"] for r in rows} == {i for (i,) in docs.select("doc_id").collect() if zlib.crc32(str(i).encode()) % 3 == 1}
    assert np.mean([r["lang"] == r["lang_pred"] for r in rows]) > 0.95
    out = {r["doc_id"]: r for r in langid.predict(odd, model).collect()}
    assert all(out[i]["lang_pred"] == "und" and out[i]["score"] == 0 for i in (0, 1, 2, 9)) and all(0 <= r["score"] <= 1 for r in out.values())
    assert langid.predict(nothing, model).count() == 0
    assert langid.fit(nothing).languages == [] and langid.predict(odd, langid.fit(nothing)).where("lang_pred <> 'und'").count() == 0
    assert langid.keep_identified(odd, model).columns == odd.columns
    # lang, source and doc_id are no inputs of a prediction
    shuffled = docs.select((F.col("doc_id") + 10**6).alias("doc_id"), "text")
    a = {r["doc_id"]: r["lang_pred"] for r in langid.predict(docs, model).collect()}
    assert all(a[r["doc_id"] - 10**6] == r["lang_pred"] for r in langid.predict(shuffled, model).collect())


def brute_language(model, text):
    """Word after word: its row if it is known, else the mean over places of the longest known n-gram."""
    total, words = np.zeros(len(model.languages)), 0
    for raw in (text or "").split():
        word = raw.strip(langid._EDGES).lower()
        if not any(c.isalpha() for c in word):
            continue
        words += 1
        if word in model.words:
            total += model.word_rows[model.words[word]]
            continue
        padded, row = f"^{word}$", np.zeros(len(model.languages))
        for at in range(len(padded) - 1):
            found = next((padded[at : at + n] for n in range(langid.LONGEST, 0, -1) if at + n <= len(padded) and padded[at : at + n] in model.grams), None)
            if found:
                row += np.array(model.grams[found]) * len(found) / langid.LONGEST
        total += row / (len(padded) - 1)
    if not words:
        return "und", 0.0
    mean = total / words * min(words, langid.MOST_WORDS)
    chances = np.exp(mean - mean.max()) / np.exp(mean - mean.max()).sum()
    return model.languages[int(chances.argmax())], float(chances.max())


def test_language_against_brute_force(spark, docs, small):
    model = langid.fit(spark.read.parquet(f"{small}/documents.parquet"))
    texts = [t for _, t in docs] + ["zzyzx qwrtp", "über 12 !!", "Der the le el", None, "..."]
    rows = {r["doc_id"]: r for r in langid.predict(frame(spark, list(enumerate(texts))), model).collect()}
    for i, text in enumerate(texts):
        lang, score = brute_language(model, text)
        assert rows[i]["lang_pred"] == lang and abs(rows[i]["score"] - score) < 1e-9


def test_backoff_prefers_longer_grams():
    model = langid.Model(["a", "b"], {}, None, {"^": (1.0, -1.0), "^xy": (-5.0, 5.0)})
    assert np.argmax(model.gram_scores("xyz")) == 1 and np.argmax(model.gram_scores("q")) == 0
    assert langid.Scorer(model).predict("xyz xyz q")[0] == "b" and langid.Scorer(model).predict("12 --") == ("und", 0.0)


# 6 ---------------------------------------------------------------------------------------

PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{}</style></head><body><header><a href=/>Home</a><p>Site header text</p></header>
<nav><ul><li><a href=a>One</a><li><a href=b>Two</a></ul></nav><div class="cookie-notice"><p>We use cookies, and more cookies, on this site, sorry.</p></div>
<div id="wrap"><article><h1>A title</h1><p>First   paragraph, with <b>bold</b> &amp; an&nbsp;entity &#8212; done, and long enough to matter.
<p>Second, unclosed<br>broken line, with text, and <a href=c>a link</a> inside it.<ul><li>item one<li>item two</ul><script>var x = "<p>no</p>";</script></article>
<div class="comments"><p>Reader comment, rather long, with commas, to score well, really.</p></div></div>
<aside><p>Sidebar, text, here, with, commas, of, all, kinds, and more.</p></aside><form><p>Form text, with, commas</p><input></form><footer>&copy; foot</footer></body></html>"""


def test_html(spark, nothing):
    want = "A title\n\nFirst paragraph, with bold & an entity — done, and long enough to matter.\n\nSecond, unclosed broken line, with text, and a link inside it.\n\nitem one\n\nitem two"
    assert html_extract.extract(PAGE) == want
    assert html_extract.extract(None) == "" and html_extract.extract("") == "" and html_extract.extract("just text") == "just text"
    assert html_extract.extract("<p>cut off &am") and html_extract.extract("<div><p>x" * 3000)
    df = spark.createDataFrame([(1, "u", PAGE, "k", 1), (2, None, None, None, None), (1, "u", PAGE, "k", 1)], PAGES)
    rows = html_extract.main_text(df).collect()
    assert sorted((r["page_id"], r["n_chars"]) for r in rows) == [(1, len(want)), (1, len(want)), (2, 0)]
    assert html_extract.main_text(df.where("page_id < 0")).count() == 0


def test_html_beside_the_body():
    body = "<div class=body>" + "<p>A paragraph, with commas, of some length, to score well, and more of it.</p>" * 3 + "</div>"
    page = f"<body><div><ul><li><a href=a>One</a></ul></div><article><h1>The headline</h1><div class=share>Share</div>{body}<h2>Part two</h2>{body}<ul><li>apple<li>pear</ul><h2>Talk</h2><ul><li>me too</ul></article></body>"
    got = html_extract.extract(page).split("\n\n")
    assert got[0] == "The headline" and got[4] == "Part two" and got[-2:] == ["apple", "pear"] and len(got) == 10
    # a form around the page is no form of the page
    for inner in (page, body):
        assert html_extract.extract(f"<form id=f1><input>{inner}<button>Send</button></form>") == html_extract.extract(inner)
    assert "Your name" not in html_extract.extract(f"<article>{body}</article><form><p>Your name, please, and your address.</p></form>")
    # links are no part of it
    linked = html_extract.extract(f"<article><ol><li><a href=a>Up</a></ol>{body}<ul><li><a href=b>Next page</a></ul></article>")
    assert "Up" not in linked and "Next page" not in linked


def test_html_on_pages(spark, small):
    import html as entities

    for r in spark.read.parquet(f"{small}/pages.parquet").collect():
        body = regex.search(r"<article>(.*?)(</article>|\Z)", r["html"], regex.S)[1]
        body = regex.sub(r"</?(?:b|i|em|a|span)\b[^>]*>", "", body.replace("<br>", " "))
        parts = [regex.sub(r"\s+", " ", entities.unescape(regex.sub("<[^>]*>", "", b))).strip() for b in regex.split(r"</?(?:p|h1)\b[^>]*>", body)]
        assert html_extract.extract(r["html"]) == "\n\n".join(p for p in parts if p)


# 7 and 10 --------------------------------------------------------------------------------


def strange_texts():
    rng = random.Random(1)
    pieces = ["a", " ", "\n", " b", "  ", "'s", "é", "1", "!!", "\t", "word", " word", "   ", "　", "😀", "ß", "'LL", "ﬁ", "٣", "²", "\x1c", "\x1f", " !\x1e", "\x85", "\u2003", "<|endoftext|>", "\U00018da7", "\ua7ce"]
    return ["".join(rng.choice(pieces) for _ in range(rng.randrange(0, 120))) for _ in range(800)] + ["", " ", "x" * 5000, " " * 3000 + "a", "a " * 3000, LONG[:50_000], "<|endoftext|> first", "a <|endoftext|> b", "<|endoftext|>", "good a !\x1c b", "a !\x1f", "a \x1cb", ("x \x1d! \U00018da7 " * 9 + "<|endoftext|>") * 900]


def test_bpe_encoder(docs):
    path, pattern = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN
    plain = tiktoken.Encoding("t", pat_str=pattern, mergeable_ranks=bpe.ranks_of(path), special_tokens={})
    encoder, decoder = bpe.rank_encoder(path, pattern, True), bpe.Decoder(path)
    texts = [t for _, t in docs] + strange_texts()
    for chunk, overlap in ((bpe.CHUNK, bpe.OVERLAP), (64, 16), (37, 5)):
        for text, (ids, raw) in zip(texts, encoder.encode_all(texts, chunk, overlap)):
            want = plain.encode_ordinary(text)
            assert ids == ",".join(map(str, want)) and np.frombuffer(raw, np.uint32).tolist() == want
            assert decoder.decode(want) == text.encode()


def test_bpe_query(spark, docs, odd, nothing):
    path, pattern = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN
    plain = tiktoken.Encoding("t", pat_str=pattern, mergeable_ranks=bpe.ranks_of(path), special_tokens={})
    made = docs + [(10_000 + i, t) for i, t in enumerate(strange_texts())]
    for chunk, overlap in ((bpe.CHUNK, bpe.OVERLAP), (200, 40)):
        rows = bpe.round_trip(frame(spark, made), path, pattern, chunk, overlap).collect()
        texts = dict(made)
        assert len(rows) == len(made)
        for r in rows:
            ids = plain.encode_ordinary(texts[r["doc_id"]])
            assert (r["n_tokens"], r["ids_sha256"]) == (len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest())
            assert r["decoded_sha256"] == hashlib.sha256(texts[r["doc_id"]].encode()).hexdigest()
    out = bpe.round_trip(odd, path, pattern).collect()
    assert len(out) == odd.count() and [r["n_tokens"] for r in out if r["doc_id"] == 0] == [0]
    assert bpe.round_trip(nothing, path, pattern).count() == 0
    back = bpe.decode(bpe.encode(odd, path, pattern), path).collect()
    assert all(bytes(r["raw"]).decode() == (r["text"] or "") for r in back)


def test_tokenizers_ids(docs):
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    reference = Tokenizer.from_file(path)
    texts = [t for _, t in docs] + strange_texts()
    for chunk, overlap in ((bpe.CHUNK, bpe.OVERLAP), (37, 5)):
        for text, raw, want in zip(texts, packing.json_encoder(path).encode_all(texts, chunk, overlap), reference.encode_batch(texts, add_special_tokens=False)):
            assert np.frombuffer(raw, np.uint32).tolist() == want.ids, text[:80]
    reference.encode_special_tokens = True
    for text, raw, want in zip(texts, packing.json_encoder(path, added_ids=False).encode_all(texts), reference.encode_batch(texts, add_special_tokens=False)):
        assert np.frombuffer(raw, np.uint32).tolist() == want.ids, text[:80]
    with pytest.raises(ValueError):
        bpe.PieceEncoder(regex.compile(r"\S+|\s+"), packing.encoding_from_json(path)[0])


def brute_sum_of_squares(lengths, capacity):
    bins, out = [], []
    for s in lengths:
        counts = Counter(g for g in bins if g)
        score = lambda c: sum(n * n for n in c.values())
        best = None
        for g in sorted({g for g in counts if g >= s}) or [capacity]:
            c = counts.copy()
            if g < capacity:
                c[g] -= 1
            if g - s:
                c[g - s] += 1
            if best is None or score(c) < best[0]:
                best = (score(c), g)
        g = best[1]
        if g < capacity:
            at = next(i for i in range(len(bins) - 1, -1, -1) if bins[i] == g)
            bins[at] = g - s
            out[at].append(s)
        else:
            bins.append(capacity - s)
            out.append([s])
    return sorted(map(tuple, out)), score(Counter(g for g in bins if g))


def test_sum_of_squares():
    rng = random.Random(7)
    for _ in range(60):
        lengths = [rng.randrange(1, 21) for _ in range(rng.randrange(1, 40))]
        got = packing.sum_of_squares(lengths, 20)
        assert sorted(s for b in got for s in b) == sorted(lengths) and all(sum(b) <= 20 for b in got)
        want, score = brute_sum_of_squares(lengths, 20)
        assert sum(n * n for n in Counter(20 - sum(b) for b in got if sum(b) < 20).values()) == score and len(got) == len(want)


def gaps_of(patterns, capacity):
    out = Counter()
    for n, p in patterns:
        out[capacity - sum(p)] += n
    return out


def test_plan_is_sum_of_squares():
    rng = random.Random(6)
    for capacity in (20, 64, 128):
        for _ in range(40):
            sizes = [rng.randrange(1, capacity + 1) for _ in range(rng.randrange(1, 12))]
            counts = Counter({s: rng.choice([1, 2, 9, 60]) for s in sizes})
            one_by_one = packing.sum_of_squares(sorted(counts.elements(), reverse=True), capacity)
            assert gaps_of(packing.plan(counts, capacity), capacity) == gaps_of([(1, p) for p in one_by_one], capacity)
    # any number of items in a bounded number of steps
    counts = {s: 10**9 + 7 * s for s in range(1, 1025)}
    patterns = packing.plan(counts)
    least = -(-sum(s * n for s, n in counts.items()) // 1024)
    assert sum(n for n, _ in patterns) < 1.001 * least and len(patterns) < 300_000
    assert sum(n * sum(p) for n, p in patterns) == sum(s * n for s, n in counts.items())


@pytest.mark.parametrize("steps", [3, 50, 10**6])
def test_plan_places_every_item_once(steps):
    rng = random.Random(8)
    counts = Counter(rng.choice([1, 3, 7, 20, 64, 33, 50]) for _ in range(3000))
    patterns = packing.plan(counts, 64, steps)
    used = Counter()
    for m, p in patterns:
        assert sum(p) <= 64
        for s in p:
            used[s] += m
    assert used == counts
    gaps: list[int] = []  # first fit by falling length
    for s in sorted(counts.elements(), reverse=True):
        at = next((i for i, g in enumerate(gaps) if g >= s), None)
        if at is None:
            gaps.append(64 - s)
        else:
            gaps[at] -= s
    assert sum(m for m, _ in patterns) <= 1.02 * len(gaps) + 20


def check_packing(rows, docs):
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    reference = Tokenizer.from_file(path)
    by_doc, by_seq = defaultdict(list), defaultdict(list)
    for r in rows:
        by_doc[r["doc_id"]].append(r)
        by_seq[r["sequence_id"]].append((r["offset"], r["length"]))
    assert set(by_doc) == {i for i, _ in docs}
    for i, text in docs:
        ids = np.array(reference.encode(text or "", add_special_tokens=False).ids + [2], dtype="<u4")
        parts = sorted(by_doc[i], key=lambda r: r["piece"])
        assert [p["piece"] for p in parts] == list(range(len(parts))) and sum(p["length"] for p in parts) == len(ids)
        at = 0
        for n, p in enumerate(parts):
            assert p["start"] == at and p["ids_crc32"] == zlib.crc32(ids[at : at + p["length"]].tobytes())
            assert n == 0 or p["length"] == 1024
            at += p["length"]
    for places in by_seq.values():
        at = 0
        for offset, length in sorted(places):
            assert offset == at
            at += length
        assert at <= 1024
    total = sum(r["length"] for r in rows)
    return len(by_seq), -(-total // 1024)


def test_packing(spark, docs, odd, nothing):
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    got, least = check_packing(packing.pack(frame(spark, docs), path).collect(), docs)
    assert got <= 1.02 * least + 1
    rows = packing.pack(odd, path).collect()
    ends = Counter((r["doc_id"], r["piece"]) for r in rows)
    assert ends[1, 0] == 2 and ends[4, 0] == 2 and ends[0, 0] == 1
    assert packing.pack(nothing, path).count() == 0


# 8 ---------------------------------------------------------------------------------------


def test_warc(spark, small):
    big = "ä" * 700
    rows = [(1, "http://a/ü\r\nX: y", big, "k", 1), (5, None, big, "k", 1), (3, "http://c", big, None, 2), (7, "u", "short", "k", 1), (8, "u", "short", "k", 1), (9, "u", None, "k", 1), (9, "u", None, "k", 1), (None, "u", big, "k", 1), (-4, "u", "z" * 1000, "", 0)]
    df = spark.createDataFrame(rows, PAGES)
    index = warc.write_archives(df)
    got = sorted((r["page_id"], r["payload_bytes"], r["record_type"], r["refers_to"]) for r in warc.read_records(index).collect() if r["page_id"] is not None)
    assert warc.read_records(index.where("page_id is null")).collect()[0]["record_type"] == "response"
    assert got == [(-4, 1000, "response", None), (1, 1400, "revisit", 5), (3, 1400, "revisit", 5), (5, 1400, "response", None), (7, 5, "response", None), (8, 5, "response", None), (9, 0, "response", None), (9, 0, "response", None)]
    for r in warc.read_records(index.where("page_id in (5, 7)"), with_payload=True).collect():
        text = {5: big, 7: "short"}[r["page_id"]]
        assert bytes(r["payload"]).decode() == text and r["payload_digest"] == hashlib.sha1(text.encode()).hexdigest()
    assert warc.round_trip(df.where("page_id > 100")).count() == 0
    pages = spark.read.parquet(f"{small}/pages.parquet")
    index = warc.write_archives(pages, archive_bytes=20_000)
    assert index.select("archive").distinct().count() > 1
    want = {r["page_id"]: hashlib.sha1(r["html"].encode()).hexdigest() for r in pages.collect()}
    assert {r["page_id"]: r["payload_digest"] for r in warc.read_records(index, gap=0, most=4096).collect()} == want


def test_coalesced_ranges():
    reads = list(warc.coalesced([(0, 10), (10, 5), (40, 5), (1000, 5), (1006, 300)], 30, 200))
    assert [(a, b, len(i)) for a, b, i in reads] == [(0, 45, 3), (1000, 1005, 1), (1006, 1306, 1)]


# 9 ---------------------------------------------------------------------------------------


def brute_near(docs, width, percent):
    sets = {}
    for i, t in docs:
        w = (t or "").encode().lower().split()
        sets[i] = {tuple(w[k : k + width]) for k in range(max(1, len(w) - width + 1))} if w else set()
    ids, up = sorted(sets), {i: i for i in sets}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for n, a in enumerate(ids):
        for b in ids[:n]:
            x, y = sets[a], sets[b]
            if x and y and 100 * len(x & y) >= percent * len(x | y):
                ra, rb = root(a), root(b)
                up[max(ra, rb)] = min(ra, rb)
    return {i: (len(sets[i]), root(i)) for i in ids}


def near_copies(n=150):
    """A family whose members often differ too much from each other, though not from some third."""
    rng = random.Random(9)
    base = [f"w{rng.randrange(5000)}" for _ in range(120)]
    out = []
    for i in range(n):
        w = list(base)
        for _ in range(rng.randrange(0, 14)):
            w[rng.randrange(len(w))] = f"m{rng.randrange(10**6)}"
        out.append((50_000 + i, " ".join(w)))
    return out + [(60_000 + i, " ".join(base)) for i in range(40)]


@pytest.mark.parametrize("width,percent", [(3, 85), (5, 80)])
def test_near_duplicates(spark, docs, width, percent):
    made = docs + near_copies()
    rows = near_dedup.near_duplicates(frame(spark, made), width=width, percent=percent).collect()
    assert {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in rows} == brute_near(made, width, percent)
    assert all(r["kept"] == (r["doc_id"] == r["component_id"]) for r in rows)


def test_near_duplicates_odd(spark, odd, nothing):
    rows = near_dedup.near_duplicates(odd).collect()
    by_id = defaultdict(set)
    for r in rows:
        by_id[r["doc_id"]].add((r["n_shingles"], r["component_id"]))
    assert len(rows) == odd.count() and all(len(v) == 1 for i, v in by_id.items() if i is not None)
    assert by_id[0] == {(0, 0)} and by_id[2] == {(0, 2)} and by_id[5] == {(1, 4)} and by_id[None] == {(1, 4), (1, None)}
    assert near_dedup.near_duplicates(nothing).count() == 0
    assert near_dedup.drop_near_duplicates(odd).columns == odd.columns


def test_min_max_estimates_similarity():
    maker = near_dedup.MinMaxHash(200, 4)
    words = near_dedup._Words()
    a = near_dedup.shingle_hashes(" ".join(f"a{i}" for i in range(400)), 1, words)
    b = near_dedup.shingle_hashes(" ".join(f"a{i}" for i in range(100, 500)), 1, words)
    assert abs((maker.signature(a) == maker.signature(b)).mean() - 0.6) < 0.09


def test_components(spark):
    rng = random.Random(2)
    chain = [(i, i + 1) for i in range(200)]
    others = [(rng.randrange(1000, 1400), rng.randrange(1000, 1400)) for _ in range(250)]
    up = {}

    def root(x):
        while up.setdefault(x, x) != x:
            x = up[x]
        return x

    for a, b in chain + others:
        ra, rb = root(a), root(b)
        up[max(ra, rb)] = min(ra, rb)
    links = spark.createDataFrame(chain + others, "a long, b long")
    got = {r["id"]: r["component"] for r in components(links).collect()}
    assert got == {x: root(x) for x in up if any(a != b and x in (a, b) for a, b in chain + others)}


def test_numbering_is_gapless(spark):
    df = spark.range(500).select((F.col("id") % 3).alias("k"), "id")
    rows = common.numbered(df, ["k"], ["id"], "n", "id", 5).collect()
    by = defaultdict(list)
    for r in rows:
        by[r["k"]].append(r["n"])
    assert all(sorted(v) == list(range(len(v))) for v in by.values())
