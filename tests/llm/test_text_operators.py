"""Operators on texts against brute force, with nulls, empty and long texts, ties, repeats, empty tables and clashing columns."""

import hashlib
import itertools
import math
import random
import re
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from hopindex.llm import decontaminate, language_id, mixing, near_dedup, ngram_lm, pii, quality, queries, token_counts, toxicity

DOC = "doc_id long, text string, lang string, source string, n_chars long"


def docs_of(spark, texts, **more):
    rows = [(i, t, more.get("lang", ["en"] * len(texts))[i], more.get("source", ["s"] * len(texts))[i], len(t or "")) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, DOC)


# ---- decontamination


def _words(t):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in t or ""))


def _contaminated(text, items, window):
    words, hit, ids = _words(text), set(), set()
    for item, t in items:
        w = _words(t)
        for k in range(max(1, len(w) - window + 1) if w else 0):
            p = w[k : k + window]
            for j in range(len(words) - len(p) + 1):
                if words[j : j + len(p)] == p:
                    ids.add(item)
                    hit.update(range(j, j + len(p)))
    return len(words), hit, sorted(ids)


@pytest.mark.parametrize("blocks", [1 << 30, 40])
def test_decontamination(spark, blocks):
    rng = random.Random(1)
    voc = ["a", "B", "cé", "d9", "e-f"]
    texts = [" ".join(rng.choices(voc, k=rng.randint(0, 40))) for _ in range(40)] + [None, "", "...", "a " * 5000, "a " * 5000]
    items = [(i, " ".join(rng.choices(voc, k=rng.randint(0, 8)))) for i in range(12)] + [(20, None), (None, "a"), (21, ""), (3, "a a a")]
    docs = docs_of(spark, texts).withColumn("found", F.lit("clash"))
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = decontaminate.contamination(docs, bench, window=4, block_bytes=blocks).collect()
    assert len(got) == len(texts)
    for r in got:
        n, hit, ids = _contaminated(r["text"], [i for i in items if None not in i], 4)
        spans = [(s["first"], s["after"]) for s in r["found"]["spans"]]
        assert r["found"]["n_words"] == n and r["found"]["item_ids"] == ids
        assert {k for a, b in spans for k in range(a, b)} == hit and all(a[1] < b[0] for a, b in itertools.pairwise(spans))


def test_decontamination_digest_and_cut(spark):
    docs = docs_of(spark, ["One, two THREE four", "clean", None])
    bench = spark.createDataFrame([(7, "two three"), (12, "four")], "item_id long, text string")
    found = decontaminate.contamination(docs, bench)
    rows = {r["doc_id"]: r for r in decontaminate.digest(found).collect()}
    assert (rows[0]["n_words"], rows[0]["n_hit"], rows[0]["n_items"], rows[0]["contaminated"]) == (4, 3, 2, True)
    assert rows[0]["items_sha256"] == hashlib.sha256(b"12,7").hexdigest() and rows[2]["items_sha256"] == hashlib.sha256(b"").hexdigest()
    assert not rows[1]["contaminated"] and not rows[2]["contaminated"]
    assert [r["text"] for r in decontaminate.remove_spans(found).orderBy("doc_id").collect()] == ["One, ", "clean", None]
    assert decontaminate.contamination(docs.limit(0), bench).count() == 0
    assert decontaminate.contamination(docs, bench.limit(0)).filter(F.size("found.spans") > 0).count() == 0


# ---- personal data

PATTERNS = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def _luhn(d):
    return sum(int(c) if i % 2 == 0 else 2 * int(c) - 9 * (int(c) > 4) for i, c in enumerate(reversed(d))) % 10 == 0


def _base(text):
    out = []
    for k, (kind, pattern) in enumerate(PATTERNS.items()):
        for m in re.finditer(pattern, text or ""):
            d = re.sub("[^0-9]", "", m[0])
            if kind == "ip" and any(int(x) > 255 for x in m[0].split(".")) or kind == "card" and not (12 <= len(d) <= 19 and _luhn(d)) or kind == "phone" and not 9 <= len(d) <= 15:
                continue
            out.append((m.start(), k, m.end(), kind))
    return sorted(out)


def test_base_spans(spark):
    rng = random.Random(5)
    texts = ["".join(rng.choices("a.@-_1234567890 +().é\U0001d4b3b", k=rng.randint(0, 120))) for _ in range(600)]
    texts += ["a@" + "b." * 5000 + "c", "1 " * 5000, "+1" + " " * 5000, "a" * 20000 + "@b.c", None, "", "x@y.z_d@e.f", "4111 1111 1111 1111 1.2.3.4.5.6.7.8", "4111 1111 1111 1111 1.2.3.4.5.6.7.8", "+1 (017) 555-7713"]
    docs = docs_of(spark, texts).withColumn("spans", F.lit(1))
    for r in pii.spans(docs).collect():
        base = [tuple(x) for x in r["base"]]
        assert base == _base(r["text"])
        assert set(base) <= {tuple(x) for x in r["spans"]}


def test_pii_digest_and_mask(spark):
    docs = docs_of(spark, ["é mail bob@ex.com or 10.0.0.1", "nothing", None])
    found = pii.spans(docs)
    rows = {r["doc_id"]: r for r in pii.digest(found).collect()}
    assert rows[0]["n_email"] == 1 and rows[0]["n_ip"] == 1 and rows[0]["n_card"] == 0
    assert rows[0]["base_sha256"] == hashlib.sha256(b"email:7:17,ip:21:29").hexdigest() and rows[0]["spans"].startswith("email:7:17")
    assert rows[2]["spans"] == "" and rows[2]["base_sha256"] == hashlib.sha256(b"").hexdigest()
    assert [r["text"] for r in pii.mask(found).orderBy("doc_id").collect()] == ["é mail [EMAIL] or [IP]", "nothing", None]
    assert pii.spans(docs.limit(0)).count() == 0


def test_pii_in_a_text_of_many_spans(spark):
    piece = "write to bob{}@ex.com, call +49 30 {} or see 10.0.{}.7 é; "
    text = "".join(piece.format(k, 1_000_000 + k, k % 400) for k in range(7000))
    found = pii.spans(spark.createDataFrame([(1, text)], "doc_id long, text string"))
    r = found.collect()[0]
    want = sorted((m.start(), m.end()) for m in re.finditer(r"bob[0-9]+@ex\.com|\+49 30 [0-9]{7}|10\.0\.(?:[01]?[0-9]?[0-9]|2[0-4][0-9]|25[0-5])\.7(?= )", text))
    assert [(x["start"], x["end"]) for x in r["base"]] == want and {(x["start"], x["end"]) for x in r["spans"]} >= set(want)
    spans, out, at = [(x["start"], x["end"], x["kind"]) for x in r["spans"]], [], 0
    for a, b, kind in spans:
        if a >= at:
            out.append(text[at:a] + f"[{kind.upper()}]")
        at = max(at, b)
    assert pii.mask(found).collect()[0]["text"] == "".join(out) + text[at:]


def test_labelers_are_weighed():
    # A labeler that agrees with the rest counts; one that votes at random doesn't.
    rng = random.Random(2)
    counts = Counter()
    for _ in range(4000):
        z = rng.random() < 0.4
        good = [2 if (rng.random() < 0.9) == z else 0 for _ in range(4)]
        counts[(*good, rng.choice((0, 2)))] += 1
    post = pii._estimate(counts)
    bias, weights = pii._classifier(counts, post)
    assert post[(2, 2, 2, 2, 0)] > 0.95 and post[(0, 0, 0, 0, 2)] < 0.05
    assert weights[0][2] - weights[0][0] > 3 * abs(weights[4][2] - weights[4][0])


# ---- tokens


def test_allocation_rule():
    tokens, crossing = token_counts.allocate(np.array([2, 6, 8]), np.array([0, 4, 6]), np.array([4, 6, 9]))
    assert tokens.tolist() == [2, 0, 1] and crossing == 1  # 2..6 is half in each: the earlier section gets it
    rng = random.Random(3)
    for _ in range(500):
        ends = sorted(rng.sample(range(1, 41), rng.randint(0, 10))) + [41]
        cuts = sorted(rng.sample(range(42), 2 * rng.randint(0, 5)))
        starts, stops = cuts[::2], cuts[1::2]
        want, at = [0] * len(starts), 0
        for e in ends:
            shares = [max(0, min(b, e) - max(a, at)) for a, b in zip(starts, stops, strict=True)]
            if any(shares):
                want[shares.index(max(shares))] += 1
            at = e
        assert token_counts.allocate(np.array(ends), np.array(starts, int), np.array(stops, int))[0].tolist() == want


def test_token_counts(spark):
    texts = ["One line.\nTwo lines, élan.\n\nEnd", "", None, " " * 20000 + "x\n" * 3, "same\n", "same\n", "w" * 100_000]
    docs = docs_of(spark, texts).withColumn("n_tokens", F.lit("clash"))
    encoder = token_counts.Encoder(*token_counts.vocabulary())
    for r in token_counts.token_counts(docs).collect():
        t = r["text"] or ""
        ends = encoder.ends(t)
        assert r["n_tokens"] == len(ends) == sum(r["section_tokens"]) and r["n_sections"] == len(r["section_tokens"]) == len(t.splitlines())
        assert not t or ends[-1] == len(t.encode())
        if len(t) < 1000:
            assert len(ends) == len(encoder.encoding.encode_ordinary(t))
    own = docs.withColumn("parts", F.array(F.struct(F.lit(0).cast("long").alias("start"), F.lit(5).cast("long").alias("end")), F.struct(F.lit(5).cast("long").alias("start"), F.lit(10**9).alias("end"))))
    r = {x["doc_id"]: x for x in token_counts.token_counts(own, sections="parts").collect()}
    assert r[0]["n_sections"] == 2 and sum(r[0]["section_tokens"]) == r[0]["n_tokens"] and r[0]["n_crossing"] == 1
    assert token_counts.token_counts(docs.limit(0)).count() == 0


# ---- near duplicates


def _sets(texts, width):
    out = []
    for t in texts:
        w = re.findall(r"[^\x20\x09-\x0D]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in t or ""))
        out.append({tuple(w[k : k + width]) for k in range(max(1, len(w) - width + 1))} if w else set())
    return out


def _components(ids, sets, percent=80):
    root = {k: k for k in range(len(ids))}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in itertools.combinations(range(len(ids)), 2):
        common = len(sets[a] & sets[b])
        if sets[a] and 100 * common >= percent * (len(sets[a]) + len(sets[b]) - common):
            root[find(a)] = find(b)
    least = {}
    for k in range(len(ids)):
        least.setdefault(find(k), []).append(ids[k])
    return [min(least[find(k)]) if sets[k] else ids[k] for k in range(len(ids))]


def test_near_duplicates(spark):
    rng = random.Random(4)
    word = lambda: "".join(rng.choices("abcdefgh", k=4))
    texts = []
    for _ in range(12):  # chains of edits: neighbours are near, ends are not
        w = [word() for _ in range(rng.choice((6, 30, 120)))]
        for _ in range(rng.randint(1, 12)):
            w = list(w)
            w[rng.randrange(len(w))] = word()
            texts.append(" ".join(w))
    texts += texts[:5] + [None, "", " \n", "one two", "One  TWO", "two one", "x " * 3000, "x " * 2999]
    rng.shuffle(texts)
    ids = rng.sample(range(1000), len(texts))
    docs = spark.createDataFrame([(i, t, "clash") for i, t in zip(ids, texts, strict=True)], "doc_id long, text string, kept string")
    for width in (4, 5):
        sets = _sets(texts, width)
        want = _components(ids, sets)
        got = {r["doc_id"]: r for r in near_dedup.near_duplicates(docs, width).collect()}
        assert [got[i]["component_id"] for i in ids] == want and [got[i]["n_shingles"] for i in ids] == list(map(len, sets))
        assert all(got[i]["kept"] == (i == c) for i, c in zip(ids, want, strict=True))
    got = {r["doc_id"]: r["component_id"] for r in near_dedup.near_duplicates(docs, 4, percent=50).collect()}
    assert [got[i] for i in ids] == _components(ids, _sets(texts, 4), 50)


def test_keep_one(spark):
    rows = [(1, "a b c d e f", "x"), (2, "A b c d e f", "y"), (3, "q", "z"), (3, "q", "z"), (4, None, "n"), (None, "lone text", "u"), (5, "", "e")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    kept = near_dedup.keep_one(docs)
    assert sorted((r["doc_id"] or 0) for r in kept.collect()) == [0, 1, 3, 4, 5] and kept.columns == docs.columns
    # Ids that repeat with other texts, and copies without an id: rows are judged by their texts.
    rows = [(1, "a b c d e f"), (1, "g h i j k l"), (0, "g h i j k l"), (None, "m n o p q r"), (None, "m n o p q r"), (7, None), (7, None)]
    again = near_dedup.keep_one(spark.createDataFrame(rows, "doc_id long, text string"))
    assert sorted(map(str, again.collect())) == sorted(map(str, (spark.createDataFrame([rows[k] for k in (0, 2, 3, 5, 6)], "doc_id long, text string").collect())))
    assert near_dedup.keep_one(docs.limit(0)).count() == 0


def test_cells_match_brute_force():
    rng = np.random.default_rng(6)
    plan = near_dedup.Plan.of(80)
    assert (plan.bands, plan.rows, plan.far) == (64, 7, 82)
    signer = near_dedup.Signer(plan.bands, plan.rows)
    core = rng.integers(0, 1 << 62, 60).astype(np.uint64)
    sets = [np.unique(np.concatenate([core[rng.random(60) < 0.9], rng.integers(0, 1 << 62, rng.integers(0, 12)).astype(np.uint64)])) for _ in range(60)]
    sketches = np.stack([signer.sign(s)[1] for s in sets])
    names = np.arange(60)
    links = near_dedup.cell_links(False, np.zeros(60, int), names, names, sketches, sets, 80, plan.far)
    want = _components(list(range(60)), [set(s.tolist()) for s in sets])
    root = list(range(60))
    for a, b in links:
        root = [root[b] if x == root[a] else x for x in root]
    assert len(set(root)) == len(set(want)) and all(want[a] == want[b] for a, b in links)


# ---- languages


def test_language_profiles(spark):
    rng = random.Random(9)
    stems = {"en": ["the", "and", "ing", "was", "they"], "de": ["der", "und", "ung", "schä", "ein"], "fr": ["les", "que", "é", "tion", "eau"]}
    texts, langs = [], []
    for lang, s in stems.items():
        for _ in range(40):
            texts.append(" ".join("".join(rng.choices(s, k=2)) for _ in range(30)))
            langs.append(lang)
    more = [None, "", "123 ...", "12 \U0001f600", "the and", "x" * 100_000]
    docs = docs_of(spark, texts + more, lang=langs + [None, "en", "de", "fr", None, None]).withColumn("score", F.lit("clash"))
    profiles = language_id.learn(docs)
    assert set(profiles) == set(stems) and all(len(p) <= language_id.TOP for p in profiles.values())
    counts = Counter()
    for t, lang in zip(texts, langs, strict=True):
        if lang == "en":
            s = re.sub(r"[^\w]+", " ", f" {t.lower()} ")
            counts.update(g for n in (1, 2, 3) for k in range(len(s) - n + 1) if (g := s[k : k + n]).strip())
    name = lambda g: "".join(chr(g >> s & 0x1FFFFF) for s in (42, 21, 0) if g >> s & 0x1FFFFF)
    assert counts[name(profiles["en"][0])] == max(counts.values())
    got = {r["doc_id"]: r for r in language_id.predict(docs, profiles).collect()}
    assert sum(got[k]["lang_pred"] == langs[k] for k in range(len(texts))) == len(texts)
    assert all(got[k]["lang_pred"] == "und" and got[k]["score"] == 0 for k in range(len(texts), len(texts) + 4))
    assert got[len(texts) + 4]["lang_pred"] == "en" and all(0 <= r["score"] <= 1 for r in got.values())
    assert language_id.learn(docs.limit(0)) == {} and language_id.predict(docs, {}).filter("lang_pred <> 'und'").isEmpty()


# ---- language model


@pytest.mark.parametrize("order,buckets", [(1, 16), (2, 10**9), (2, 16), (3, 64), (4, 2000)])
def test_language_model(spark, order, buckets):
    texts = ["a b a b c", "A  b\tc d", "a b a c", None, "", "b b b b", "a b a b c", "é " * 2000]
    docs = docs_of(spark, texts).withColumn("score", F.lit("clash"))
    tokens = [[*(t or "").encode().lower().split(), None] for t in texts]
    model = ngram_lm.train(docs.filter("doc_id <> 1"), order=order, bucket_bytes=buckets)
    train = [t for k, t in enumerate(tokens) if k != 1]
    c = Counter(w for t in train for w in t)
    n, v = sum(c.values()), len(c)
    padded = lambda t: ["<s>"] * (order - 1) + t
    counts = {order: Counter(tuple(padded(t)[i : i + order]) for t in train for i in range(len(t)))}
    for k in range(order - 1, 0, -1):  # a shorter n-gram counts the words that it follows
        counts[k] = Counter(g[1:] for g in counts[k + 1])
    d = {k: ngram_lm._discounts(np.array([sum(x == i for x in g.values()) for i in (1, 2, 3, 4)])) for k, g in counts.items()}

    def prob(gram):
        k = len(gram)
        if not k:
            return 1 / (v + 1)
        after = [x for g, x in counts[k].items() if g[:-1] == gram[:-1]]
        if not after:
            return prob(gram[1:])
        return (counts[k][gram] - d[k][min(counts[k][gram], 3)] + sum(d[k][min(x, 3)] for x in after) * prob(gram[1:])) / sum(after)

    for context in {g[:-1] for g in counts[order]}:
        assert abs(sum(prob((*context, w)) for w in [*c, "unknown"]) - 1) < 1e-9
    for r in ngram_lm.score(docs, model).collect():
        t = tokens[r["doc_id"]]
        assert (r["n_tokens"], r["n_known"], r["train_tokens"]) == (len(t), sum(w in c for w in t), n)
        assert math.isclose(r["base_score"], sum(math.log10((c[w] + 0.5) / (n + 0.5 * (v + 1))) for w in t), rel_tol=1e-9)
        assert math.isclose(r["score"], sum(math.log10(prob(tuple(padded(t)[i : i + order]))) for i in range(len(t))), rel_tol=1e-9)
    empty = ngram_lm.score(docs, ngram_lm.train(docs.limit(0), order=order)).collect()
    assert all(r["n_known"] == 0 and math.isfinite(r["score"]) for r in empty)
    assert ngram_lm.score(docs.limit(0), model).count() == 0


# ---- classifiers


def _held_out(spark):
    sf = "/root/testdata/sf0.01"
    return spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")


def test_quality_on_held_out_rows(spark):
    docs, labels = _held_out(spark)
    got = queries.op6_quality(spark, "/root/testdata/sf0.01").join(labels, "doc_id").filter("held_out").collect()
    good, bad = [r["score"] for r in got if r["quality"] == 1], [r["score"] for r in got if r["quality"] == 0]
    auc = sum((a > b) + 0.5 * (a == b) for a in good for b in bad) / (len(good) * len(bad))
    assert auc > 0.85 and all(0 <= r["score"] <= 1 and r["predicted"] == (r["score"] >= 0.7) for r in got)


def test_classifiers_on_odd_tables(spark):
    texts = [None, "", "fine words here", "you idiot scum", "you idiot scum", "z" * 50_000, "ok"]
    docs = docs_of(spark, texts).withColumn("score", F.lit("clash")).withColumn("toxic", F.lit("clash"))
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    odd = spark.createDataFrame([(2, 1, 0), (3, 0, 1), (4, None, None), (None, 1, 1), (99, 0, 0), (2, 1, 0)], "doc_id long, quality int, toxic int")
    vectors = quality.word_vectors(docs)
    for labels in (none, odd):
        scored = quality.predict(docs, vectors, quality.fit(docs, labels, vectors)).collect()
        assert len(scored) == len(texts) and all(0 <= r["score"] <= 1 for r in scored) and scored[3]["score"] == scored[4]["score"]
        judged = toxicity.predict(docs, toxicity.fit(docs, labels)).collect()
        assert len(judged) == len(texts) and judged[0]["toxic"] == judged[1]["toxic"] and judged[3]["toxic"] == judged[4]["toxic"]
    assert not any(r["toxic"] for r in toxicity.predict(docs, toxicity.fit(docs, none)).collect())
    assert quality.predict(docs.limit(0), quality.word_vectors(docs.limit(0)), quality.fit(docs, none, vectors)).count() == 0


def test_toxicity_on_held_out_rows(spark):
    docs, labels = _held_out(spark)
    chain = toxicity.fit(docs.filter("doc_id % 3 <> 1"), labels)
    got = toxicity.predict(docs.filter("doc_id % 3 = 1"), chain).join(labels.withColumnRenamed("toxic", "label"), "doc_id").collect()
    terms = {"idiot", "moron", "stupid", "loser", "clown", "trash", "scum", "worthless", "pathetic", "disgusting"}
    marked = [r for r in got if terms & set(_words(r["text"]))]
    assert len(marked) > 5 and sum(r["toxic"] for r in marked) >= 0.9 * len(marked)
    assert sum(r["toxic"] for r in got if r["label"] == 0) <= 0.02 * len(got)


def test_toxicity_by_stems_whose_forms_are_rare(spark):
    rng = np.random.default_rng(3)
    word = lambda: "".join(rng.choice(list("abcdefghij"), 7))
    texts, toxic = [], [int(i % 5 == 0) for i in range(400)]
    for y in toxic:
        texts.append(" ".join([word() for _ in range(20)] + ["zwork" + word() for _ in range(4 * y)]))
    docs = docs_of(spark, texts, lang=["de" if i % 2 else "fr" for i in range(400)])
    labels = spark.createDataFrame(list(enumerate(toxic)), "doc_id long, toxic int")
    got = toxicity.predict(docs.filter("doc_id >= 300"), toxicity.fit(docs.filter("doc_id < 300"), labels)).collect()
    assert len(got) == 100 and all(r["toxic"] == (r["doc_id"] % 5 == 0) for r in got)


def test_toxicity_recall_of_each_language(spark):
    sf = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet").withColumnRenamed("toxic", "label")
    chain = toxicity.fit(docs.filter("doc_id % 3 <> 1"), labels, "label")
    got = toxicity.predict(docs.filter("doc_id % 3 = 1"), chain).join(labels, "doc_id").groupBy("lang", "label").agg(F.avg(F.col("toxic").cast("int")).alias("share")).collect()
    assert {r["lang"] for r in got} == {"de", "en", "es", "fr"}
    for r in got:
        assert r["share"] >= 0.8 if r["label"] == 1 else r["share"] <= 0.01, r


def test_repeated_ids_bring_one_row_each(spark):
    texts = ["calm words stand here"] * 30 + ["zwork foul zwork line"] * 30
    docs = docs_of(spark, texts)
    many = docs.unionByName(docs).unionByName(docs.withColumn("text", F.concat("text", F.lit(" more"))))
    labels = spark.createDataFrame([(i, int(i >= 30), int(i >= 30)) for i in range(60)], "doc_id long, toxic int, quality int")
    seen = []
    fit_chain, fit_network = toxicity.fit_chain, quality.fit_network
    try:
        toxicity.fit_chain = lambda rows, *a, **k: seen.append(len(rows)) or fit_chain(rows, *a, **k)
        quality.fit_network = lambda x, y, *a: seen.append(len(y)) or fit_network(x, y, *a)
        toxicity.fit(many, labels)
        quality.fit(many, labels, quality.word_vectors(many))
    finally:
        toxicity.fit_chain, quality.fit_network = fit_chain, fit_network
    assert seen == [60, 60]


def test_chain_uses_earlier_probabilities():
    rng = np.random.default_rng(1)
    rows = [np.unique(rng.integers(0, 50, 8)).astype(np.int32) for _ in range(600)]
    first = np.array([int(3 in r) for r in rows])
    second = first * (rng.random(600) < 0.9)
    chain = toxicity.fit_chain(rows, {"one": first, "two": second}, ("one", "two"))
    assert chain.models[1].earlier.shape == (1,) and chain.models[1].earlier[0] > 0
    p = chain.probabilities(rows)
    assert p[first == 1, 1].min() > p[first == 0, 1].max()


# ---- mixing


def _targets(sizes):
    names = sorted((s for s in sizes if s is not None), key=lambda s: s.encode()) + ([None] if None in sizes else [])
    weight = {s: (5, 2, 1)[k % 3] for k, s in enumerate(names)}
    out, open_, left = {}, set(names), 1.5 * sum(sizes.values())
    while open_:
        share = {s: left * weight[s] / sum(weight[x] for x in open_) for s in open_}
        full = {s for s in open_ if share[s] >= 2 * sizes[s]}
        if not full:
            return out | share
        out |= {s: 2.0 * sizes[s] for s in full}
        left -= sum(2.0 * sizes[s] for s in full)
        open_ -= full
    return out


def test_mixing(spark):
    rng = random.Random(11)
    rows = []
    for i in range(3000):
        s = rng.choices(["big", "b", "Zed", None, "é", "tiny"], [50, 20, 10, 10, 9, 1])[0]
        rows.append((i, "w " * rng.choice((0, 1, 5, 40, 300)), s, "clash"))
    rows += [(1, "w w", "b", "x"), (1, "w w", "b", "x"), (None, "w", "b", "x"), (None, "w", "b", "x"), (7, None, "big", "x")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, taken string")
    got = mixing.copies(mixing.sizes(docs)).collect()
    assert len(got) == len(rows)
    sizes = Counter()
    for _, t, s, _ in rows:
        sizes[s] += len((t or "").split())
    want, taken, longest = _targets(sizes), Counter(), Counter()
    for r in got:
        assert r["source_size"] == sizes[r["source"]] and math.isclose(r["target"], want[r["source"]], rel_tol=1e-9)
        assert r["taken"] in (0, r["size"], 2 * r["size"])
        taken[r["source"]] += r["taken"]
        longest[r["source"]] = max(longest[r["source"]], r["size"])
    assert all(abs(taken[s] - want[s]) <= longest[s] for s in sizes)
    again = mixing.copies(mixing.sizes(docs.repartition(7))).collect()
    key = lambda rs: sorted((str(r["doc_id"]), str(r["source"]), r["size"], r["copy"], r["taken"]) for r in rs)
    assert key(got) == key(again)
    assert mixing.copies(mixing.sizes(docs.limit(0))).count() == 0
