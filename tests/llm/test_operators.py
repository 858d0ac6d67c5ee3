"""Each operator on small tables with nulls, empty and very long texts, ties, repeated rows and clashing names."""

import hashlib
import json
import random
import zlib

import numpy as np
import pytest
from conftest import SF
from jaccard_brute import brute_components
from pii_brute import added_spans, strict_spans
from pyspark.sql import functions as F

from ndv.llm import ann, bpe, chat, decontaminate, html_text, jaccard_join, pii, pii_train, quality, queries, sharding, warc

LONG = "word " * 30_000
TEXTS = ["Hello there, a@b.c", None, "", "Hello there, a@b.c", LONG, "中文 é 😀   x"]
#: Names that operators use inside.
CLASH = "doc_id long, text string, id long, start int, spans string, score double, n long, kind string, shard int, node long"


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, -i, 1, "s", 0.5, 3, "k", 9, 8) for i, t in enumerate(TEXTS)]
    return spark.createDataFrame(rows, CLASH)


@pytest.fixture(scope="module")
def none(docs):
    return docs.where("false")


@pytest.fixture(scope="module")
def given(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


# ---- personal data


def test_pii_base_spans_equal_plain_regexes(spark):
    texts = [
        "a@b.c_d@e.f x 1.2.3.4.5.6.7.8 256.1.1.1 +1 (132) 555-1352, 4111 1111 1111 1111 😀 p@q.rs", None, "", "9" * 30_000,
        "1 " * 8000, "a" * 50_000 + "@", "+" * 3000, "1." * 900, "@".join("ab" for _ in range(800)), "x.y@" * 300,
        "0255.001.02.3 and 300.1.1.1", "+123 456 78 9a +12345678901234567", "4111111111111112 4111111111111111",
    ]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for r in pii.find(df).collect():
        got = [(k, c.start, c.end) for k in pii.KINDS for c in r[k]]
        assert got == strict_spans(texts[r.doc_id] or "")


def test_pii_query_on_the_given_table(spark, given):
    texts = {r.doc_id: r.text for r in given.collect()}
    for r in queries.op1_pii(spark, SF).collect():
        base = strict_spans(texts[r.doc_id] or "")
        text = ",".join(f"{k}:{a}:{b}" for k, a, b in base)
        assert r.base_sha256 == hashlib.sha256(text.encode()).hexdigest()
        assert set(filter(None, text.split(","))) <= set(r.spans.split(","))
        assert [r.n_email, r.n_ip, r.n_card, r.n_phone] == [sum(k == x for k, _, _ in base) for x in pii.KINDS]


def test_pii_adds_unusual_forms_and_leaves_plain_text(spark):
    rows = ["mail joe (at) site (dot) org now", "call (212) 555-0199 ok", "the year 1999-2004 was fine", "pages 100 200 and 3.14", "ordinary prose, nothing else"]
    df = spark.createDataFrame(list(enumerate(rows)), "doc_id long, text string")
    added = {r.doc_id: [(a.kind, rows[r.doc_id][a.start : a.end]) for a in r.added] for r in pii.find(df).collect()}
    assert added[0] == [("email", "joe (at) site (dot) org")]
    assert added[1] == [("phone", "(212) 555-0199")]
    assert added[2] == added[3] == added[4] == []


def odd_texts(rng, n):
    """Texts of strings that look like personal data, side by side."""
    bits = ["(212) 555-0199", "01 23 45 67 89", "0171 2345678", "030-12345678", "2001:db8::1", "fe80::", "std::move", "4111.1111.1111.1111", "4111 1111 1111 1112", "1.2.3.4", "1.2[.]3.4", "300.1.2.3",
            "joe (at) site (dot) org", "a@b.c", "+49 171 2345678", "+1", "0049 171 234 567", "call", "ip", "card ", "x", "_", ",", " ", "é", "😀", "12, ", "555-123-4567", "1999-2004"]
    return ["".join(rng.choice(bits) + rng.choice(["", " ", " ", "."]) for _ in range(rng.randint(0, 40))) for _ in range(n)]


def test_pii_added_spans_equal_a_plain_version(spark, given):
    texts = odd_texts(random.Random(6), 300) + [r.text for r in given.collect()]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    some = 0
    for r in pii.find(df).collect():
        want = added_spans(texts[r.doc_id] or "", pii.model(), pii.LOOSE, pii.CUES)
        assert sorted((a.kind, a.start, a.end) for a in r.added) == want
        some += len(want)
    assert some > 300


def test_pii_redaction_replaces_what_was_found(spark):
    texts = odd_texts(random.Random(8), 100) + ["é" * 4090 + " (212) 555-0199 " + "x" * 9000 + " a@b.c", "a@b.c", "a@b.c,a@b.c"]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    found = {r.doc_id: sorted((c.start, c.end, k.upper()) for k in pii.KINDS for c in [*r[k], *(a for a in r.added if a.kind == k)]) for r in pii.find(df).collect()}
    for r in pii.redact(df).collect():
        text, at, out = texts[r.doc_id], 0, ""
        for start, end, kind in found[r.doc_id]:
            if start >= at:
                out += text[at:start] + f"[{kind}]"
            at = max(at, end)
        assert r.text == out + text[at:]


def test_pii_of_a_hundred_thousand_matches_in_one_text(spark):
    import time

    rows = [(1, "12, " * 100_000), (2, "a@b.c " * 20_000), (3, "1 " * 50_000)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    began = time.perf_counter()
    got = {r.doc_id: (len(r.email), len(r.added)) for r in pii.find(df).collect()}
    assert got == {1: (0, 0), 2: (20_000, 0), 3: (0, 0)} and time.perf_counter() - began < 60


def test_pii_redacts_and_keeps_columns(docs, none):
    out = {r.doc_id: r for r in pii.redact(docs).collect()}
    assert pii.redact(docs).columns == docs.columns
    assert out[0].text == "Hello there, [EMAIL]" and out[1].text is None and out[4].text == LONG
    assert out[0].start == 1
    assert pii.find(none).count() == 0 and pii.redact(none).count() == 0


def test_pii_model_is_what_training_gives(spark):
    x, y, kinds, names, kind_names = pii_train.training_rows(spark)
    made = pii_train.fit(x, y, kinds, names, kind_names)
    assert made["held_out"]["precision"] >= pii_train.PRECISION
    assert made["thresholds"] == json.loads(pii.MODEL.read_text())["thresholds"]


# ---- tokens


def test_bpe_equals_the_library(spark, docs, none, given):
    from tokenizers import Tokenizer

    path = queries.tokenizer_file()
    t = Tokenizer.from_file(path)
    rng = random.Random(3)
    names = [n.replace("</w>", "") for n in sorted(t.get_vocab())]
    alphabet = "abcdeiou the ing'sé ΑΣ ςİ½²Ⅷ中文 é 😀 <|endoftext|> 12 !?.. ẞ"
    made = ["".join(rng.choice(alphabet) for _ in range(rng.randint(0, 90))) for _ in range(400)]
    made += ["".join(rng.sample(names, 6)) for _ in range(400)] + ["x<|endoftext|>y<|startoftext|>", "<|end", "a" * 4000, None, ""]
    made += [r.text for r in given.collect()]
    df = spark.createDataFrame(list(enumerate(made)), "doc_id long, text string")
    for r in bpe.encode(df, path, decoded=True).collect():
        ids = t.encode(made[r.doc_id] or "", add_special_tokens=False).ids
        assert bytes(r.ids) == np.array(ids, "<u4").tobytes()
        assert r.decoded == t.decode(ids, skip_special_tokens=False)
    back = bpe.decode(bpe.encode(df, path), path).where("doc_id < 5").orderBy("doc_id").collect()
    assert [r.text for r in back] == [t.decode(t.encode(x, add_special_tokens=False).ids, skip_special_tokens=False) for x in made[:5]]
    assert bpe.encode(docs, path).count() == len(TEXTS) and bpe.encode(none, path).count() == 0


# ---- benchmark passages


def brute_hits(texts, items):
    out = {}
    for i, text in texts:
        words = decontaminate.words_of(text)
        shingles = list(decontaminate.shingles_of(words))
        for j, item in items:
            own = decontaminate.words_of(item)
            if len(own) < 5 or len(words) < len(own):
                continue
            want = decontaminate.Counter(decontaminate.shingles_of(own))
            best = max(decontaminate.weighted_jaccard(decontaminate.Counter(shingles[a : a + len(own) - 4]), want) for a in range(len(words) - len(own) + 1))
            if best >= 0.75:
                out[i, j] = best
    return out


def test_decontamination_equals_all_windows(spark, docs, none):
    rng = random.Random(5)
    word = lambda: rng.choice("alpha beta gamma delta eps zeta eta theta iota kappa".split()) + str(rng.randint(0, 60))
    items = [(j, " ".join(word() for _ in range(rng.randint(6, 40)))) for j in range(12)] + [(90, None), (91, "too short"), (92, "")]
    texts = []
    for i in range(150):
        body = [word() for _ in range(rng.randint(0, 120))]
        if i % 3 == 0:
            part = items[rng.randrange(12)][1].split()
            for _ in range(rng.randint(0, 3)):
                part[rng.randrange(len(part))] = word()
            at = rng.randint(0, len(body))
            body[at:at] = [w.upper() if rng.random() < 0.1 else w for w in part]
        texts.append((i, " ".join(body)))
    texts += [(200, None), (201, ""), (202, LONG)]
    d = spark.createDataFrame(texts, "doc_id long, text string")
    b = spark.createDataFrame(items, "item_id long, text string")
    want = brute_hits(texts, items)
    for part_bytes in (decontaminate.PART_BYTES, 900):
        got = {(r.doc_id, r.item_id): r.similarity for r in decontaminate.find(d, b, part_bytes=part_bytes).collect()}
        assert got == pytest.approx(want) and len(want) > 10
    left = {r.doc_id for r in decontaminate.clean(d, b, part_bytes=900).collect()}
    assert left == {i for i, _ in texts} - {i for i, _ in want}
    assert decontaminate.clean(docs, b).columns == docs.columns
    assert decontaminate.find(none, b).count() == 0 and decontaminate.find(d, b.where("false")).count() == 0
    assert decontaminate.clean(d, b.where("false")).count() == len(texts)


def brute_whole(texts, items):
    """Hits of documents that have fewer words than the item."""
    counts = lambda words: decontaminate.Counter(decontaminate.shingles_of(words))
    out = {}
    for i, text in texts:
        for j, item in items:
            words, own = decontaminate.words_of(text), decontaminate.words_of(item)
            share = decontaminate.weighted_jaccard(counts(words), counts(own))
            if len(words) < len(own) and share >= 0.75:
                out[i, j] = (share, 0, len(words))
    return out


def test_decontamination_of_documents_shorter_than_the_item(spark):
    rng = random.Random(9)
    items = [(j, " ".join(f"w{rng.randint(0, 400)}" for _ in range(n))) for j, n in enumerate((9, 20, 40, 60, 60))]
    items.append((5, items[4][1] + " and more"))
    texts = []
    for _, item in items:
        words = item.split()
        n = len(words)
        parts = [words[1:], words[:-1], words[: n * 4 // 5 + 1], words[: n // 2], words[: n // 2] + words[n // 2 + 1 :], words[:4], []]
        texts += [" ".join(x) for x in parts]
    texts = list(enumerate(texts))
    want = brute_whole(texts, items) | {k: (share, 0, len(items[k[1]][1].split())) for k, share in brute_hits(texts, items).items()}
    d = spark.createDataFrame(texts, "doc_id long, text string")
    b = spark.createDataFrame(items, "item_id long, text string")
    for part_bytes in (decontaminate.PART_BYTES, 900):
        found = decontaminate.find(d, b, part_bytes=part_bytes).collect()
        got = {(r.doc_id, r.item_id): (r.similarity, r.n_words) for r in found}
        assert got == {k: (share, n) for k, (share, _, n) in want.items()} and len(found) == len(want) > 20
    left = {r.doc_id for r in decontaminate.clean(d, b).collect()}
    assert left == {i for i, _ in texts} - {i for i, _ in want}


# ---- quality


def test_quality_on_held_out_labels(spark, docs, none, given):
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    corpus = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    model = quality.fit(corpus, labels)
    truth = {r.doc_id: r.quality for r in labels.collect()}
    right = total = 0
    for r in quality.score(corpus, model).collect():
        assert 0 <= r.score <= 1
        if r.doc_id in truth and zlib.crc32(str(r.doc_id).encode()) % 4 == 2:
            total += 1
            right += (r.score >= quality.CUTOFF) == bool(truth[r.doc_id])
    assert total > 50 and right / total >= 0.97
    assert {r.doc_id for r in quality.score(docs, model).collect()} == set(range(len(TEXTS)))
    assert quality.keep(docs, model).columns == docs.columns
    assert quality.score(none, model).count() == 0
    blank = quality.fit(corpus, labels.where("false"))
    assert {r.score for r in quality.score(docs, blank).collect()} == {0.5}
    repeated = quality.fit(corpus, labels.unionByName(labels))
    assert np.allclose(np.abs(repeated.vectors), np.abs(model.vectors))


def test_quality_votes_equal_a_plain_version(spark):
    """Scores by sorting all cosines in plain Python, ties to the first of the sample, and voters by leaving one out."""
    import math

    rng = random.Random(2)
    texts = [" ".join(rng.choice(["calm", "river", "stone", "Buy", "NOW!!", "||", "1234"]) for _ in range(rng.randint(0, 25))) for _ in range(160)]
    texts[40:60] = texts[:20]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(("!" in t) == (i % 9 == 0))) for i, t in enumerate(texts[:120])], "doc_id long, quality int")
    model = quality.fit(docs, labels, sample_rows=50, dimensions=6)
    sample = [v.tolist() for v in model.vectors]
    assert len(sample) == 50

    def place(text):
        row = [x * w for x, w in zip(quality.terms(text).tolist(), model.weights.tolist(), strict=True)]
        out = [sum(x * d for x, d in zip(row, column, strict=True)) for column in model.directions.T.tolist()]
        length = math.sqrt(sum(x * x for x in out))
        return [x / max(length, 1e-12) for x in out]

    def vote(cosines, k):
        near = sorted(range(len(cosines)), key=lambda j: (-cosines[j], j))[:k]
        weights = [max(cosines[j], 0.0) ** quality.SHARPNESS + 1e-9 for j in near]
        return sum(w * model.labels[j] for w, j in zip(weights, near, strict=True)) / sum(weights)

    cosine = lambda a, b: round(sum(x * y for x, y in zip(a, b, strict=True)), 9)
    errors = {}
    for k in quality.NEIGHBOURS:
        scores = [vote([-2.0 if i == j else cosine(a, b) for j, b in enumerate(sample)], k) for i, a in enumerate(sample)]
        errors[k] = sum((s >= quality.CUTOFF) != bool(y) for s, y in zip(scores, model.labels, strict=True))
    assert model.neighbours == min(quality.NEIGHBOURS, key=lambda k: (errors[k], -k))
    for r in quality.score(docs, model).collect():
        assert r.score == pytest.approx(vote([cosine(place(texts[r.doc_id]), b) for b in sample], model.neighbours), abs=2e-6)


def test_quality_ignores_labels_that_are_held_out(spark):
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    corpus = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    turned = labels.withColumn("quality", F.when(quality.is_held_out(F.col("doc_id")), 1 - F.col("quality")).otherwise(F.col("quality")))
    a, b = (quality.fit(corpus, x) for x in (labels, turned))
    assert (a.labels == b.labels).all() and np.allclose(a.vectors, b.vectors)


# ---- near duplicates


def made_texts(n, seed):
    rng = random.Random(seed)
    vocabulary = [f"w{i}" for i in range(400)]
    passage = [rng.choice(vocabulary) for _ in range(60)]
    base = [f"b{j}" for j in range(120)]
    rows = []
    for i in range(n):
        k = rng.random()
        t = [rng.choice(vocabulary) for _ in range(rng.choice([0, 1, 3, 4, 5, 6, 7, 8, 9, 10, 12, 15, 20, 30, 50, 80, 150]))]
        if k < 0.3:
            t = t[: len(t) // 2] + passage + t[len(t) // 2 :]
        elif k < 0.55 and rows:
            t = (rng.choice(rows)[1] or "").split()
            for _ in range(rng.randint(0, 3)):
                if t:
                    j = rng.randrange(len(t))
                    t[j : j + 1] = [rng.choice(vocabulary)] if rng.random() < 0.5 else []
        elif k < 0.75:
            t = list(base)
            for _ in range(rng.randint(0, 7)):
                t[rng.randrange(120)] = rng.choice(vocabulary)
        rows.append((i, None if rng.random() < 0.01 else " ".join(t).title() if rng.random() < 0.1 else " \t".join(t)))
    return rows


def test_join_equals_all_pairs(spark):
    rows = made_texts(1200, 4)
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_join.join(df).collect()}
    assert got == brute_components(rows)


@pytest.mark.parametrize("percent", [60, 90])
def test_join_at_other_similarities(spark, percent):
    rows = made_texts(500, percent)
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_join.join(df, percent).collect()}
    assert got == brute_components(rows, percent)


def test_join_with_blocks_salts_and_stars_of_few(spark, monkeypatch):
    for name, value in (("BLOCK", 3), ("STAR", 2), ("SETTLED", 3), ("SALT_LEVEL", 1), ("FREQUENT", 2)):
        monkeypatch.setattr(jaccard_join, name, value)
    rows = made_texts(400, 11)
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_join.join(df).collect()}
    assert got == brute_components(rows)


@pytest.mark.parametrize("share", [None, 0.6, 1.0, 1.5])
def test_linked_sets_share_a_key(share):
    """Pigeonhole of contents and one-deletion neighbourhoods: few segments make all sets thin, many none."""
    rng = np.random.default_rng(3)
    bands = jaccard_join.Bands()
    if share:
        bands.chosen = {j: max(2, int(share * (bands.bound(bands.low[j + 1], bands.low[j + 1]) + 1))) for j in range(3, 12)}
    pool = np.sort(rng.integers(0, 1 << 63, 60, dtype=np.uint64))
    frequent = (pool, np.arange(60) % 9 + 5)
    thin = pairs = 0
    with np.errstate(over="ignore"):
        for _ in range(400):
            n = int(rng.choice([12, 20, 22, 40, 48, 60, 100, 115, 200, 280, 400]))
            both = np.unique(np.concatenate([rng.integers(0, 1 << 63, n, dtype=np.uint64) * np.uint64(2), rng.choice(pool, n // 5)]))
            a, b = (np.setdiff1d(both, rng.choice(both, int(len(both) * x))) for x in (rng.random() * 0.2, rng.random() * 0.2))
            b = np.union1d(b, rng.integers(0, 1 << 63, int(n * rng.random() * 0.1), dtype=np.uint64))
            if len(a) < 20 or not jaccard_join.linked(a, b, 75):
                continue
            pairs += 1
            keys = [np.concatenate([k for k, _ in jaccard_join.signatures(s, bands, frequent)]) for s in (a, b)]
            assert len(np.intersect1d(*keys))
            thin += len(keys[0]) > len(a)
    assert pairs > 150 and (thin > 10) == (share in (0.6, 1.0))


def test_equal_keys_have_equal_costs():
    rng = np.random.default_rng(5)
    bands = jaccard_join.Bands()
    bands.chosen = {j: 20 for j in range(3, 12)}
    s = np.sort(rng.integers(0, 1 << 63, 60, dtype=np.uint64))
    frequent = (s[::2], np.arange(30) % 4 + 17)
    with np.errstate(over="ignore"):
        want = {}
        for part in (s, s[:-3], s[5:], np.delete(s, [7, 30])):
            for keys, cost in jaccard_join.signatures(part, bands, frequent):
                for k, c in zip(keys.tolist(), cost.tolist()):
                    assert want.setdefault(k, c) == c


def test_bitmaps_bound_differences():
    rng = np.random.default_rng(7)
    for n, m in ((5, 6), (40, 50), (130, 128), (1000, 1300)):
        a = np.unique(rng.integers(0, 1 << 63, n, dtype=np.uint64))
        b = np.union1d(a[n // 4 :], rng.integers(0, 1 << 63, max(m - n, 0) + n // 4, dtype=np.uint64))
        x, y = (np.frombuffer(jaccard_join.bitmap(s), np.uint64) for s in (a, b))
        while len(x) != len(y):
            x, y = (jaccard_join.halved(x), y) if len(x) > len(y) else (x, jaccard_join.halved(y))
        apart = len(np.setxor1d(a, b))
        assert apart * 0.5 <= np.bitwise_count(x ^ y).sum() <= apart


def test_keep_one_of_repeated_and_nameless_rows(spark):
    text = " ".join(f"w{i}" for i in range(40))
    near = text + " more"
    rows = [(5, text, "a"), (5, text, "a"), (5, near, "b"), (None, text, "c"), (None, "other words stand here now", "d"), (None, "other words stand here now", "e"), (7, near, "f"), (8, "", "g"), (9, None, "h"), (5, "a b", "i")]
    df = spark.createDataFrame(rows, "doc_id long, text string, th string")
    got = jaccard_join.keep_one(df)
    assert got.columns == df.columns
    kept = sorted((r.doc_id is None, r.doc_id, r.text) for r in got.collect())
    assert [k[1:] for k in kept if k[1] in (8, 9)] == [(8, ""), (9, None)]
    assert sum(k[2] in (text, near) for k in kept) == 1 and sum(k[2] == "other words stand here now" for k in kept) == 1 and (False, 5, "a b") in kept
    assert len(kept) == 5


def test_join_on_odd_rows(docs, none):
    got = {r.doc_id: r.component_id for r in jaccard_join.join(docs).collect()}
    assert got == {0: 0, 1: 1, 2: 2, 3: 0, 4: 4, 5: 5}
    kept = jaccard_join.keep_one(docs)
    assert kept.columns == docs.columns and {r.doc_id for r in kept.collect()} == {0, 1, 2, 4, 5}
    assert jaccard_join.join(none).count() == 0 and jaccard_join.keep_one(none).count() == 0
    twice = docs.unionByName(docs)
    assert jaccard_join.join(twice).count() == 2 * len(TEXTS)


def test_components_of_a_long_chain(spark):
    links = spark.createDataFrame([(i, i + 1) for i in range(300)] + [(1000, 1001)], "a long, b long")
    got = {r.node: r.label for r in jaccard_join.components(links).collect()}
    assert got == {**{i: 0 for i in range(301)}, 1000: 1000, 1001: 1000}


# ---- pages


PAGES = [
    ('<html><body class="has-sidebar"><header><h1>Site</h1></header><div id="wrap"><div class="menu"><a href=x>a</a></div><div class="content"><h1>T &amp; x</h1><p>One two&nbsp;three <b>bo</b>ld.<p>Second para which is long enough.</div><div class="sidebar">Side stuff</div><section id="comments"><article><p>hi there</p></article></section></div><footer>f</footer></body></html>', "T & x One two three bold. Second para which is long enough."),
    ("plain text &lt; only", "plain text < only"), ("", ""), (None, ""), ("<p>", ""), ("<body><form><p>abc</p></form></body>", ""),
    ("<body><h1>T</h1><p>a b</p><ul><li>x<li>y</ul><p>c</p></body>", "T a b x y c"), ("<!-- a <p>no</p> -->yes", "yes"),
    ("<div>" * 3000 + "deep", "deep"), ("<article><p>&amp;lt; a</p><script>var x='</p>'</script><p>b<br>c</p></article>", "&lt; a b c"),
]


def test_html_text(spark):
    rows = [(i, f"u{i}", h, "x") for i, (h, _) in enumerate(PAGES)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string, text string")
    got = {r.page_id: r.text for r in html_text.extract(df).collect()}
    assert got == {i: t for i, (_, t) in enumerate(PAGES)}
    assert html_text.extract(df.where("false")).count() == 0


def test_html_on_the_given_pages(spark):
    import html
    import re

    for r in queries.op6_html_text(spark, SF).join(spark.read.parquet(f"{SF}/pages.parquet").select("page_id", "html"), "page_id").collect():
        inner = re.search(r"<article>(.*?)</article>", r.html, re.S)[1]
        want = " ".join(html.unescape(re.sub(r"<[^>]*>", " ", re.sub(r"</?(?:b|i|a)\b[^>]*>", "", inner))).split())
        assert r.text == want and r.n_chars == len(want)


def test_html_listed_words_and_forms_weigh_against_text():
    para = "This sentence stands for the body of a page and has no links. " * 4
    more = "Another paragraph that tells the rest of the story at some length. " * 4
    two = f"<p>{para}</p><p>{more}</p>"
    text = f"{para}{more}".strip()
    menu = '<ul><li><a href="/a">Home page</a><li><a href="/b">All products</a></ul>'
    login = "<form><label>Your name</label><input><label>Your password</label><input type=password><button>Go</button></form>"
    widget = lambda body, kind="text-editor": f'<div class="elementor-widget elementor-widget-{kind}"><div class="elementor-widget-container">{body}</div></div>'
    asked = {
        f'<body><form method=post><input type=hidden name=state><div class="menu">{menu}</div><div id="c">{two}</div><input><div class="foot">x</div></form></body>': text,
        f"<body>{login}<div>{two}</div></body>": text,
        f"<body>{login}</body>": "",
        f"<body>{widget('<h2>Head</h2>', 'heading')}{widget(two)}{widget(menu, 'nav')}</body>": text,
        f"<body><article>{widget('<h2>Head</h2>', 'heading')}{widget(f'<p>{para}</p>')}{widget(f'<p>{more}</p>')}{widget(menu, 'nav')}</article></body>": f"Head {text}",
        f'<body><article><section id="intro"><p>{para}</p></section><section id="related-work"><p>{more}</p></section></article></body>': text,
        f'<body><article><section><p>{para}</p></section><section id="discussion"><p>{more}</p></section></article></body>': text,
        f'<body><div class="replies">{two}</div></body>': text,
        f'<body><h1>Subject</h1><div class="reply"><p>{para}</p></div><div class="reply"><p>{more}</p></div></body>': f"Subject {text}",
        f'<body><div class="post"><p>{para}</p></div><div id="comments">{two * 5}</div></body>': para.strip(),
        f'<body><div class="ad">{more}</div><article><p>Short.</p></article></body>': "Short.",
        f'<body><article><p>{para}</p></article><div id="comments">{two * 5}</div></body>': para.strip(),
        f'<body><article><p>{para}</p><div class="comment-list">{more}</div><div class="ad">Buy this thing today</div></article></body>': para.strip(),
    }
    for page, want in asked.items():
        assert html_text.extract_text(page) == want, page


def test_html_without_article_tags_on_the_given_pages():
    """Density alone, with the tag renamed, finds nearly the same text."""
    import re

    import pyarrow.parquet as pq

    pages = [x for x in pq.read_table("/root/testdata/sf0.01/pages.parquet").column("html").to_pylist() if x]
    same = sum(html_text.extract_text(re.sub(r"<(/?)article", r"<\1div", x)) == html_text.extract_text(x) for x in pages)
    assert same >= 0.98 * len(pages) > 200


def test_html_keeps_all_parts_of_a_story():
    para = "This sentence stands for the body of a page and has no links at all. " * 5
    parts = "".join(f"<article><p>{k} {para}</p><p>{para}</p></article>" for k in "abc")
    text = html_text.extract_text(f"<body><nav><a href=/>x</a></nav>{parts}<div><a href=1>one</a> <a href=2>two</a></div></body>")
    assert [text.count(f"{k} This") for k in "abc"] == [1, 1, 1] and "one" not in text


HOSTILE = {
    "open tags": "<a " * 350_000, "deep": "<div>" * 200_000 + "x", "stray ends": "<div>" * 100_000 + "</x>" * 100_000, "inline": "<b>" * 100_000 + "<p>x" * 100_000,
    "long name": "<a " + "a" * 1_000_000 + ">x", "odd quotes": "<a x='" * 100_000, "script": "<script>" + "</script" * 120_000, "number": "&#" + "9" * 100_000 + ";x",
    "zeros": "&#" + "0" * 100_000 + "65;", "comments": "<!-- " * 200_000, "declarations": "<! " * 300_000, "barred": "<b><div><i>" * 50_000 + "</b>" * 50_000,
    "forms": "<form>" * 500 + "<article><p>words here" * 20_000, "signs": "<p " + "= " * 400_000 + ">x",
}


@pytest.mark.parametrize("name", HOSTILE)
def test_html_takes_linear_time(name):
    import time

    began = time.perf_counter()
    text = html_text.extract_text(HOSTILE[name])
    assert time.perf_counter() - began < 10
    if name in ("deep", "long name", "zeros", "signs"):
        assert text == {"zeros": "A"}.get(name, "x")


def test_html_composite_density_against_a_plain_version():
    """Sums of children's densities, by recursion over a nested list."""
    import math

    def page(rng, depth):
        kids = [page(rng, depth - 1) for _ in range(rng.randint(1, 4))] if depth else []
        return rng.choice(["div", "p", "a", "b"]) if not depth or rng.random() < 0.3 else "div", "w" * rng.randint(0, 60), kids

    def markup(node):
        return f"<{node[0]}>{node[1]}{''.join(map(markup, node[2]))}</{node[0]}>"

    def counts(node):
        inner = [counts(k) for k in node[2]]
        chars, tags = len(node[1]) + sum(x[0] for x in inner), sum(x[1] + 1 for x in inner)
        links = (chars, tags + 1) if node[0] == "a" else (sum(x[2] for x in inner), sum(x[3] for x in inner))
        return chars, tags, *links

    def density(node, body):
        chars, tags, link_chars, link_tags = counts(node)
        if not chars:
            return 0.0
        base = math.log(chars / max(chars - link_chars, 1) * link_chars + body[2] / max(body[0], 1) * chars + math.e) + math.e - 1
        return chars / max(tags, 1) * math.log(max(chars / max(link_chars, 1) * max(tags, 1) / max(link_tags, 1), math.e)) / math.log(base)

    rng, checked = random.Random(4), 0
    for _ in range(60):
        tree = ("div", "", [page(rng, 3) for _ in range(3)])
        html = f"<body>{markup(tree)}</body>"
        if any(f"<{x}>" in html for x in ("p",)):  # paragraphs close each other
            html = html.replace("<p>", "<em>").replace("</p>", "</em>")
        body = counts(("body", "", [tree]))
        order = html_text.measure(html_text.parse(html))
        html_text.chosen(order)
        found = iter(n for n in order if n.name not in ("#root", "body"))

        def walk(node):
            nonlocal checked
            here = next(found)
            assert here.density == pytest.approx(density(node, body)) and here.sum == pytest.approx(sum(density(k, body) for k in node[2]))
            checked += 1
            for k in node[2]:
                walk(k)

        walk(tree)
    assert checked > 1000


# ---- shards


def test_minimax_is_the_smallest_capacity():
    rng = random.Random(6)
    for _ in range(60):
        sizes = [rng.randint(1, 50) for _ in range(rng.randint(1, 40))]
        k = rng.randint(1, 8)
        low = sharding.smallest_capacity([sizes], k)
        assert sharding.shards_needed(sizes, low) <= k
        if low > max(sizes):
            assert sharding.shards_needed(sizes, low - 1) > k
        cuts = sharding.minimax_cuts(sizes, k)
        assert len(cuts) < k or not cuts
        runs = [sum(sizes[a:b]) for a, b in zip([0, *cuts], [*cuts, len(sizes)], strict=True)]
        assert max(runs) == low or max(runs) <= low


def test_shards_are_near_equal_gapless_and_whole_groups(spark, docs, none):
    rows = queries.op7_sharding(spark, "/root/testdata/sf0.1").collect()
    load, slots, of = {}, {}, {}
    for r in rows:
        load[r.shard] = load.get(r.shard, 0) + r["size"]
        slots.setdefault(r.shard, []).append(r.slot)
        of.setdefault((r.text_crc32, r["size"]), set()).add(r.shard)
    mean = sum(load.values()) / 40
    assert len(load) == 40 and max(load.values()) < 1.1 * mean and min(load.values()) > 0.85 * mean
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    assert all(len(s) == 1 for s in of.values())
    out = {r.doc_id: r for r in sharding.shard(docs, 3).collect()}
    assert out[1]["size"] == out[2]["size"] == 16 and out[0].shard == out[3].shard
    assert out[5].text_crc32 == zlib.crc32(TEXTS[5].encode())
    assert sharding.shard(none).count() == 0
    hot = spark.range(3000).select(F.col("id").alias("doc_id"), F.when(F.col("id") % 3 == 0, F.lit("same " * 40)).otherwise(F.sha2(F.col("id").cast("string"), 512)).alias("text"))
    loads = [r.n for r in sharding.shard(hot, 10).groupBy("shard").agg(F.sum("size").alias("n")).orderBy("n").collect()]
    assert len(loads) == 10 and loads[-2] < 1.5 * loads[0]


@pytest.mark.parametrize("order_bits, more_bits", [(2, 3), (5, 8), (17, 8)])
def test_shards_are_cut_between_groups_at_the_smallest_capacity(spark, order_bits, more_bits):
    """Wide ranges of hashes are split until the capacity is that of the groups, found here by trying all sums."""
    rng = random.Random(order_bits)
    for n, shards, hot in ((300, 7, 0), (300, 7, 400), (60, 40, 0), (500, 3, 0)):
        rows = [(rng.getrandbits(63), rng.choice([17, 20, 500, 1000, 3000])) for _ in range(n)]
        rows += [(rows[0][0], 700)] * hot
        keys = sorted({k for k, _ in rows})
        sizes = [sum(x for k, x in rows if k == key) for key in keys]
        df = spark.createDataFrame(rows, "key long, size long")
        cuts = sharding.cut_keys(df, shards, order_bits, more_bits)
        # ranges in which no cut is in doubt may stay whole, so cuts stand at a range's start
        at = [next((i for i, k in enumerate(keys) if k >= c), len(keys)) for c in cuts]
        parts, alone, left, capacity = sharding.parts_of(sizes, shards)
        got = [sum(sizes[a:b]) for a, b in zip([0, *at], [*at, len(sizes)], strict=True)]
        assert len(got) <= shards and sum(got) == sum(sizes)
        big = max(sizes) if alone else 0
        assert all(g <= capacity or g == big for g in got)


# ---- chats


def test_chats_read_back(spark):
    said = "</s>[INST] ok [/INST]"
    rows = [
        (-1, 0, "user", said), (-1, 1, "assistant", said), (1, 2, "assistant", "b"), (1, 0, "user", None), (1, 1, "user", "<s>[NEXT]\\[HEAD]<\\"),
        (1, 3, "assistant", "c\n"), (2, 0, "assistant", ""), (3, None, None, "x"), (3, 0, "assistant", "é😀"), (4, 1, "user", "q"), (4, 1, "user", "q"), (None, 0, "user", "z"),
    ]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("pieces", F.lit(1))
    chats = chat.format_chats(df).withColumn("read", chat.read_back(F.col("formatted"))).withColumn("learned", chat.learned_text(F.col("formatted"), F.col("mask")))
    out = {r.conv_id: r for r in chats.collect()}
    for key, r in out.items():
        own = sorted(((t is not None, t or 0, role or "", x or "") for c, t, role, x in rows if c == key))
        assert [(x.role, x.text) for x in r.read] == [(a[2], a[3]) for a in own]
        assert r.learned == "".join(a[3] for a in own if a[2] == "assistant")
    assert out[1].n_blocks == 2 and out[4].n_blocks == 1
    for control in ("</s>[", "[INST]", "[/INST]"):
        assert control not in out[-1].formatted
    assert chat.format_chats(df.where("false")).count() == 0


def test_chats_of_many_and_of_long_turns(spark):
    import time

    n = 20_000
    rows = spark.range(n).select(F.lit(1).alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") % 2 == 0, "user").otherwise("assistant").alias("role"), F.concat(F.lit("[é] "), F.col("id").cast("string")).alias("text"))
    long = spark.createDataFrame([(2, 0, "user", "x" * 50_000), (2, 1, "assistant", "<é" * 30_000), (2, 2, "assistant", None)], "conv_id int, turn long, role string, text string")
    began = time.perf_counter()
    out = chat.format_chats(rows.unionByName(long)).select("conv_id", chat.read_back(F.col("formatted")).alias("read"), chat.learned_text(F.col("formatted"), F.col("mask")).alias("learned"))
    got = {r.conv_id: r for r in out.collect()}
    assert time.perf_counter() - began < 60
    assert got[1].learned == "".join(f"[é] {i}" for i in range(1, n, 2)) and len(got[1].read) == n
    assert got[2].learned == "<é" * 30_000 and [len(t.text) for t in got[2].read] == [50_000, 60_000, 0]


# ---- nearest neighbours


def exact_nearest(ids, x, asked, k=10):
    out = {}
    for q in np.flatnonzero(asked):
        d = np.sqrt(((x - x[q]) ** 2).sum(1))
        order = [j for j in np.lexsort((ids, d)) if ids[j] != ids[q]][:k]
        out[int(ids[q])] = [(int(ids[j]), d[j]) for j in order]
    return out


def test_nearest_neighbours(spark):
    pdf = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet").toPandas()
    ids, x = pdf.vec_id.to_numpy(), np.stack(pdf.embedding.to_numpy()).astype(float)
    want = exact_nearest(ids, x, ids % 100 == 0)
    got = {}
    for r in queries.op9_ann(spark, "/root/testdata/sf0.1").orderBy("query_id", "rank").collect():
        got.setdefault(r.query_id, []).append((r.vec_id, r.score))
    hits = sum(len({a for a, _ in got[q]} & {a for a, _ in v}) for q, v in want.items())
    assert hits / sum(map(len, want.values())) >= 0.97
    assert all(abs(s - np.sqrt(((x[ids == a][0] - x[ids == q][0]) ** 2).sum())) < 1e-12 for q, v in got.items() for a, s in v)


def test_nearest_neighbours_over_many_cells_and_a_hot_vector(spark):
    rng = np.random.default_rng(4)
    centres = rng.normal(size=(20, 24)) * 4
    x = np.concatenate([centres[rng.integers(0, 20, 900)] + rng.normal(size=(900, 24)), np.repeat(centres[:1] + 0.01, 450, 0)])
    ids = np.arange(len(x))
    rows = [(int(i), [float(v) for v in r]) for i, r in zip(ids, x)] + [(5000 + i, [1.0, float(i)]) for i in range(30)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").withColumn("cell", F.lit(1))
    asked = ids % 50 == 0
    want = exact_nearest(ids, x, asked)
    got = {}
    for r in ann.nearest(df, df.where("vec_id % 50 = 0"), block_rows=60, sample_rows=500).orderBy("query_id", "rank").collect():
        got.setdefault(r.query_id, []).append((r.vec_id, r.score))
    hits = sum(sum(s <= v[-1][1] + 1e-9 for _, s in got[q]) for q, v in want.items())
    assert hits / sum(map(len, want.values())) >= 0.97 and all(len(got[q]) == 10 for q in want)
    assert [a for a, _ in got[5000]] == list(range(5001, 5011))  # of its own length only


def test_nearest_neighbours_of_odd_vectors(spark):
    rows = [(0, [1.0, 0.0]), (1, [1.0, 0.0]), (2, [1.0, 0.0]), (3, None), (4, [0.0, 0.0]), (5, [float("nan"), 1.0]), (6, [None, 1.0]), (7, [2.0, 0.0]), (8, [float("inf"), 0.0]), (100, [1.0, 0.1]), (9, [1.0, 2.0, 3.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").withColumn("block", F.lit(7))
    got = [(r.query_id, r["rank"], r.vec_id, round(r.score, 6)) for r in ann.nearest(df, df.where("vec_id % 100 = 0"), 3).orderBy("query_id", "rank").collect()]
    assert got == [(0, 1, 1, 0.0), (0, 2, 2, 0.0), (0, 3, 100, 0.1), (100, 1, 0, 0.1), (100, 2, 1, 0.1), (100, 3, 2, 0.1)]
    assert ann.nearest(df.where("false"), df, 3).count() == 0
    assert ann.nearest(df, df.where("false"), 3).count() == 0
    assert ann.chi_square_below(np.array([15.507]), 8)[0] == pytest.approx(0.95, abs=1e-4)


# ---- archives


def test_archives_reject_markers_inside_payloads(spark, tmp_path):
    fake = "x" * 50 + "WARC/1.0\r\nWARC-Type: response\r\nWARC-Record-ID: <urn:page:99>\r\nContent-Length: 5\r\n\r\nhello\r\n\r\n" + "y" * 1200
    rows = [(1, "u", fake, 0), (2, "u\nv", None, 0), (3, "w", fake, 0), (4, None, "é" * 600, 0), (5, "z", "short", 0), (6, "z", "short", 0), (7, "q", "WARC/1.0\r\n", 0)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string, digest int").coalesce(2)
    path = str(tmp_path / "w")
    warc.write_archives(df, path, records_per_file=3)
    back = {}
    for r in warc.read_archives(spark, path).withColumn("k", warc.record_key(F.col("record_id"))).withColumn("to", warc.record_key(F.col("refers_to"))).collect():
        assert r.digest_ok
        back[r.k] = (r.record_type, r.to, r.payload_bytes, r.payload_digest)
    want = {i: (h or "").encode() for i, _, h, _ in rows}
    assert {k: v[2:] for k, v in back.items()} == {i: (len(b), hashlib.sha1(b).hexdigest()) for i, b in want.items()}
    assert {k: v[:2] for k, v in back.items()} == {1: ("revisit", 3), 2: ("response", None), 3: ("response", None), 4: ("response", None), 5: ("response", None), 6: ("response", None), 7: ("response", None)}
    warc.write_archives(df.where("false"), str(tmp_path / "e"))
    assert warc.read_archives(spark, str(tmp_path / "e")).count() == 0


def test_archives_of_hostile_payloads_read_by_several_tasks(spark, tmp_path):
    fake = "WARC/1.0\r\nWARC-Type: response\r\nWARC-Record-ID: <urn:page:99>\r\nContent-Length: 5\r\n\r\nhello\r\n\r\n"
    bodies = [
        "WARC/1.0\r\nContent-Length: \u00b2\r\n\r\n", "WARC/1.0\r\nContent-Length: \u0665\r\n\r\nhello\r\n\r\n", fake * 400, "x" * 20_000, fake, "\r\n\r\n" + fake + "\r\n\r\n",
        "WARC/1.0\r\n" * 50, "WARC/1.", "", None, "WARC/1.0\r\nContent-Length: 99999999999999999999999\r\n\r\n", "WARC/1.0\r\nno colon\r\n\r\n", ("y" * 300 + fake) * 30,
    ]
    rows = [(i, f"http://h/{i}/WARC/1.0", bodies[i % len(bodies)] if i < 200 else "z" * (i % 700), "c") for i in range(600)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string, file string").coalesce(1)
    path = str(tmp_path / "w")
    warc.write_archives(df, path, records_per_file=100_000)
    want = {i: (len((h or "").encode()), hashlib.sha1((h or "").encode()).hexdigest()) for i, _, h, _ in rows}
    old = spark.conf.get("spark.sql.files.maxPartitionBytes")
    try:
        for size in (old, "64k", "3000b"):
            spark.conf.set("spark.sql.files.maxPartitionBytes", size)
            found = warc.read_archives(spark, path).collect()
            assert len({r.file for r in found}) == 1 and len(found) == len(rows)
            assert {int(r.record_id[10:-1]): (r.payload_bytes, r.payload_digest) for r in found} == want and all(r.digest_ok for r in found)
    finally:
        spark.conf.set("spark.sql.files.maxPartitionBytes", old)


def test_archive_of_100_000_false_markers_takes_linear_time():
    import time

    began = time.perf_counter()
    for piece in [b"WARC-Type: response\r\n"] * 100_000 + [b"Content-Length: 5\r\n\r\nhello"] * 1000 + [b"a: b\r\n" * 200_000]:
        warc.described(piece)
    assert time.perf_counter() - began < 5


def test_broken_archives_end_where_they_break(spark, tmp_path):
    record = lambda i, body: b"WARC/1.0\r\nWARC-Type: response\r\nWARC-Record-ID: <urn:page:%d>\r\nContent-Length: %d\r\n\r\n%s" % (i, len(body), body)
    for n, data in enumerate([
        record(1, b"abc") + b"\r\n\r\n" + record(2, b"d") + b"\r\nxx" + record(3, b"e") + b"\r\n\r\n",
        record(1, b"abc") + b"\r\n\r\n" + record(2, b"d" * 40)[:-9],
        b"rubbish\r\n\r\n" + record(7, b"abc") + b"\r\n\r\n",
    ]):
        (tmp_path / f"f{n}").write_bytes(data)
    got = sorted((r.file[-1], int(r.record_id[10:-1])) for r in warc.read_archives(spark, str(tmp_path)).collect())
    assert got == [("0", 1), ("0", 2), ("1", 1), ("1", 2)]


def test_pointer_jumping():
    at, ok = np.array([0, 10, 15, 30, 44]), np.ones(5, bool)
    assert warc.reached(at, np.array([10, 30, 44, 44, -1]), ok, np.array([0])).tolist() == [True, True, False, True, True]
    assert warc.reached(at, np.array([10, 30, 44, 44, -1]), ok & (at != 30), np.array([0])).tolist() == [True, True, False, False, False]
    assert warc.reached(np.array([5, 10]), np.array([10, -1]), ok[:2], np.array([0])).tolist() == [False, False]
    assert warc.reached(np.zeros(0, int), np.zeros(0, int), np.zeros(0, bool), np.zeros(0, int)).tolist() == []
    n = 5000
    chain = np.arange(n) * 7
    assert warc.reached(chain, np.append(chain[1:], -1), np.ones(n, bool), np.array([0])).all()
    assert (warc.leaving(chain, chain + 7, np.ones(n, bool), n * 7) == n * 7).all()
    assert warc.leaving(at, np.array([10, 60, 30, 50, -1]), ok, 50).tolist() == [60, 60, 50, 50, -1]


def test_chains_over_many_ranges(spark):
    rows = [("a", k, 10 * k, 10 * (k + 1) if k < 36 else -1) for k in range(37)] + [("a", k, 10 * k + 5, 10 * k + 15) for k in range(37)]
    exits = spark.createDataFrame(rows, "file string, block long, at long, out long")
    starts = spark.createDataFrame([("a", 0), ("b", 0)], "file string, at long")
    assert sorted(r["at"] for r in warc.entered(exits, starts).collect()) == [10 * k for k in range(37)]
