"""Learned operators by held-out accuracy; files by exact round trips; the pipeline by brute force."""

import hashlib

import duckdb
import numpy as np
import pandas as pd
import pytest

import corpus_pipeline
from summable.llm import decontaminate, mixing, quality_rules, queries, toxicity, warc, weak_quality
from summable.llm.common import connected_components

SF, LARGER = "/root/testdata/sf0.001", "/root/testdata/sf0.01"


# --- 3: weak labels ------------------------------------------------------------------------------


@pytest.mark.parametrize("n", [2_000, 100_000])
def test_op3_recovers_accuracies_and_classes(n):
    rng = np.random.default_rng(1)
    good = rng.random(n) < 0.7
    cols = []
    for wrong_good, right_bad in ((0.05, 0.9), (0.1, 0.8), (0.02, 0.7), (0.15, 0.85), (0.05, 0.6), (0.1, 0.9), (0.03, 0.75), (0.08, 0.8)):
        v = np.where(good, np.where(rng.random(n) < wrong_good, -1, 1), np.where(rng.random(n) < right_bad, -1, 1))
        cols.append(np.where(rng.random(n) < 0.1, 0, v))
    votes = np.stack(cols, 1)
    patterns, inverse, counts = np.unique(votes, axis=0, return_inverse=True, return_counts=True)
    share, table, post = weak_quality.expectation_maximisation(patterns, counts.astype(float))
    assert share == pytest.approx(0.7, abs=0.03)
    assert ((post[inverse.reshape(-1)] >= 0.5) == good).mean() > 0.97
    truth = np.where(good, 1, -1)[:, None]
    right = (votes == truth).sum(axis=0) / (votes != 0).sum(axis=0)
    assert np.abs(weak_quality.accuracies(patterns, counts.astype(float), post) - right).max() < 0.02
    ids = np.array([weak_quality.pattern_id(tuple(p)) for p in patterns])
    assert (weak_quality.pattern_votes(ids) == patterns).all()


def test_op3_against_a_fit_over_documents(spark):
    """Posteriors of whole texts by a plain loop over documents; ties get equal results."""
    rows = [(r["doc_id"], r["text"]) for r in spark.read.parquet(f"{SF}/documents.parquet").collect()]
    votes = [weak_quality.votes(t) for _, t in rows]
    good = [1 / (1 + np.exp(-(2.0 - 3.0 * v.count(-1)))) for v in votes]
    for _ in range(weak_quality.ROUNDS):
        share = (sum(good) + 1) / (len(good) + 2)
        chance = []
        for k in range(len(votes[0])):
            cell = {(c, x): weak_quality.PSEUDO * weak_quality.PRIOR[c][int(x > 0)] for c in (0, 1) for x in (-1, 1)}
            for v, g in zip(votes, good, strict=True):
                if v[k]:
                    cell[0, v[k]] += 1 - g
                    cell[1, v[k]] += g
            chance.append({(c, x): cell[c, x] / (cell[c, -1] + cell[c, 1]) for c, x in cell})
        new = []
        for v in votes:
            p = [np.log(1 - share), np.log(share)]
            for k, x in enumerate(v):
                if x:
                    p = [p[c] + np.log(chance[k][c, x]) for c in (0, 1)]
            new.append(1 / (1 + np.exp(min(60, max(-60, p[0] - p[1])))))
        done = max(abs(x - y) for x, y in zip(new, good, strict=True)) < 1e-10
        good = new
        if done:
            break
    got = {r["doc_id"]: r for r in weak_quality.classify(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    for (i, t), v, g in zip(rows, votes, good, strict=True):
        assert got[i]["posterior"] == pytest.approx(g, abs=1e-6) and got[i]["votes"] == "".join("-0+"[x + 1] for x in v)
    by_text = {}
    for i, t in rows:
        assert by_text.setdefault(t, got[i]["score"]) == got[i]["score"] and got[i]["good"] == (got[i]["score"] >= 0.5)


def test_op3_letters_count_wherever_they_stand():
    text = "1" * 5000 + " plain words"
    facts = {"text": text, "words": text.split(), "n": 3}
    assert weak_quality.sober_case(facts) == 1
    assert weak_quality.sober_case({"text": "1" * 5000, "words": ["1" * 5000], "n": 1}) == -1


def test_op3_agrees_with_labels_it_never_saw(spark):
    got = queries.op3_weak_quality(spark, LARGER).toPandas()
    m = got.merge(pd.read_parquet(f"{LARGER}/labels.parquet"), on="doc_id")
    assert ((m.score >= 0.5) == (m.quality == 1)).mean() > 0.95
    assert m[m.quality == 1].good.mean() > 0.97
    odd = spark.createDataFrame([(1, None), (None, ""), (2, "a"), (2, "a"), (3, "word " * 5000)], "doc_id long, text string")
    assert weak_quality.classify(odd).count() == 5
    assert weak_quality.classify(odd.limit(0)).count() == 0


# --- 4: toxicity ---------------------------------------------------------------------------------


def toy(n=400):
    rng = np.random.default_rng(2)
    words = ["haben", "morgen", "stone", "river", "light", "under", "table", "green"]
    rows, labels = [], []
    for i in range(n):
        w = list(rng.choice(words, 60))
        toxic = i % 4 == 0
        if toxic:
            w[int(rng.integers(60))] = ["zonkquat", "vexplod"][i % 8 == 0]
        rows.append((i, " ".join(w)))
        labels.append((i, int(toxic)))
    return rows, labels


def test_op4_learns_words_and_ignores_held_out_labels(spark):
    rows, labels = toy()
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r["doc_id"]: r for r in toxicity.score(docs, spark.createDataFrame(labels, "doc_id long, toxic int")).collect()}
    out = [i for i, r in got.items() if r["held_out"]]
    assert 40 < len(out) < 140
    assert np.mean([got[i]["predicted"] == labels[i][1] for i in out]) > 0.95
    flipped = [(i, 1 - y if got[i]["held_out"] else y) for i, y in labels]
    again = {r["doc_id"]: r["score"] for r in toxicity.score(docs, spark.createDataFrame(flipped, "doc_id long, toxic int")).collect()}
    assert again == {i: r["score"] for i, r in got.items()}


def plain_words(text):
    """Words by a plain expression: runs of letters and digits, and single characters of U+3000 to U+9FFF."""
    import regex

    return regex.findall(r"[\u3000-\u9FFF]|[^\W_\u00A0-\u00BF\u2000-\u2FFF\u3000-\u9FFF]+", (text or "").lower())


def brute_scores(rows, labels):
    """score by id, from dictionaries: counts of documents, both models, evidence and the fitted curve."""
    import zlib
    from collections import Counter

    fold = {i: zlib.crc32(str(i).encode()) % 5 for i, _ in rows}

    def model(folds):
        c = [Counter(), Counter()]
        for i, t in rows:
            if i in labels and fold[i] in folds:
                c[labels[i]].update(set(plain_words(t)))
        n = [sum(x.values()) for x in c]
        back = [sum(min(v, toxicity.DISCOUNT) for v in x.values()) / m for x, m in zip(c, n, strict=True)]

        def diff(w):
            q = (c[0][w] + c[1][w]) / sum(n)
            if max(c[0][w], c[1][w]) <= toxicity.DISCOUNT:
                return np.log(back[1] / back[0])
            p = [max(c[k][w] - toxicity.DISCOUNT, 0) / n[k] + back[k] * q for k in (0, 1)]
            return np.log(p[1] / p[0])

        def both(text):
            d = [diff(w) for w in plain_words(text)]
            if len(d) < 2:
                return sum(d) / 2, sum(d) / max(1, len(d))
            return max((a + b) / 2 for a, b in zip(d, d[1:])), sum(d) / len(d)

        return both

    early, late = model({1, 2, 3}), model({1, 2, 3, 4})
    fit = [(*early(t), 1.0, labels[i]) for i, t in rows if i in labels and fold[i] == 4]
    x, y, w = np.array([f[:3] for f in fit]), np.array([f[3] for f in fit]), np.zeros(3)
    ridge = np.diag([0.05, 0.05, 1e-6])
    for _ in range(200):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -40, 40)))
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + ridge, x.T @ (y - p) - ridge @ w)
        w = w + np.clip(step, -5, 5)
    return {i: 1 / (1 + np.exp(-(np.array([*late(t), 1.0]) @ w))) for i, t in rows}


def test_op4_words_and_scores_against_brute_force(spark):
    texts = ["It's 漢字mixed ÉTÉ\u00a0one\u2014two", "", "snake_case 3rd", "\u3042a b\u9f9c", "x" * 40 + " " + "x" * 41]
    key, owner = toxicity.word_hashes(texts)
    names = {}
    assert len(key) == sum(len(plain_words(t)) for t in texts)
    for (k, o), (j, w) in zip(zip(key.tolist(), owner.tolist(), strict=True), [(j, w) for j, t in enumerate(texts) for w in plain_words(t)], strict=True):
        assert o == j and names.setdefault(w, k) == k
    assert len(set(names.values())) == len(names)
    rows = [(r["doc_id"], r["text"]) for r in spark.read.parquet(f"{LARGER}/documents.parquet").collect()]
    labels = {r["doc_id"]: r["toxic"] for r in spark.read.parquet(f"{LARGER}/labels.parquet").collect()}
    want = brute_scores(rows, labels)
    df = spark.createDataFrame(rows, "doc_id long, text string")
    given = spark.createDataFrame(list(labels.items()), "doc_id long, toxic int")
    got = {r["doc_id"]: r["score"] for r in toxicity.score(df, given).collect()}
    assert got.keys() == want.keys()
    assert max(abs(got[i] - want[i]) for i in want) < 0.02  # the curve is fitted to a histogram
    paged = {r["doc_id"]: r["score"] for r in toxicity.score(df, given, page=50).collect()}
    assert paged == pytest.approx(got, abs=1e-9)


def test_op4_lookup():
    rng = np.random.default_rng(3)
    keys = np.unique(rng.integers(0, 2**48, 5000))
    table = toxicity.Lookup(keys, np.arange(len(keys)).astype(np.float32))
    values, found = table(np.concatenate([keys, keys[:10] + 1]))
    assert (values[: len(keys)] == np.arange(len(keys))).all() and found[: len(keys)].all()


def test_op4_counts_every_row_that_may_be_learnt_from(spark):
    rows, labels = toy(200)
    rows, labels = [(i, t.replace("zonkquat", "stone").replace("vexplod", "stone")) for i, t in rows], dict(labels)
    ids = spark.createDataFrame([(i,) for i, _ in rows], "doc_id long")
    fold = {r["doc_id"]: r["f"] for r in ids.select("doc_id", toxicity.fold(ids["doc_id"]).alias("f")).collect()}
    marked = [(i, t + " quorvix" if labels[i] and fold[i] == 4 else t) for i, t in rows]  # in remainder 4 only
    marked += [(1000 + k, "green quorvix river") for k in range(5)] + [(2000 + k, "green stone river") for k in range(5)]
    got = toxicity.score(spark.createDataFrame(marked, "doc_id long, text string"), spark.createDataFrame(list(labels.items()), "doc_id long, toxic int"))
    x = {r["doc_id"]: r["evidence"] for r in got.collect()}
    assert x[1000] > 0.5 > x[2000]


def test_op4_odd_rows(spark):
    docs = spark.createDataFrame([(1, None), (None, "text"), (2, ""), (2, "ab"), (3, "x" * 50_000)], "doc_id long, text string")
    none = spark.createDataFrame([], "doc_id long, toxic int")
    got = toxicity.score(docs, none).collect()
    assert len(got) == 5 and all(r["score"] < 0.5 and r["predicted"] == 0 for r in got)
    twice = spark.createDataFrame([(1, 0), (1, 1), (2, None), (None, 1)], "doc_id long, toxic int")
    assert toxicity.score(docs, twice).count() == 5
    assert toxicity.score(docs.limit(0), none).count() == 0


def test_op4_held_out_accuracy(spark):
    got = queries.op4_toxicity(spark, "/root/testdata/sf0.1").toPandas()
    m = got.merge(pd.read_parquet("/root/testdata/sf0.1/labels.parquet"), on="doc_id")
    m = m[m.held_out]
    assert (m.predicted == m.toxic).mean() > 0.95 and m[m.toxic == 0].predicted.mean() < 0.03
    assert m[m.toxic == 1].predicted.mean() > 0.85
    assert got.score.between(0, 1).all()


# --- 10: WARC ------------------------------------------------------------------------------------


def brute_pages(rows):
    first = {}
    for page, _, html in rows:
        body = (html or "").encode()
        if len(body) >= 100 and page is not None:
            k = hashlib.sha256(body).hexdigest()
            first[k] = min(first.get(k, page), page)
    out = []
    for page, _, html in rows:
        body = (html or "").encode()
        k = hashlib.sha256(body).hexdigest()
        again = page is not None and first.get(k, page) < page
        out.append((page, len(body), k, "revisit" if again else "response", first[k] if again else None))
    return sorted(map(str, out))


def test_op10_round_trip_and_lookup(spark, tmp_path):
    long, other = "<p>ü" + "x" * 200, "<p>" + "\r\n\r\ny" * 60
    rows = [(5, "http://www.A.org/b?z=1&a=2", long), (3, "http://a.org/b?a=2&z=1", long), (9, "https://b.org:8080/", other), (1, None, None), (2, "not a url\t\n", "short"), (7, "http://c.org/", "short"), (None, "http://n.org/", long), (3, "http://a.org/b?a=2&z=1", long), (8, "http://[bad", other), (4, "", "")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    out = f"file://{tmp_path}/w"
    entries = warc.write_archives(pages, out)
    directory = warc.build_index(entries, out, block_lines=3)
    got = sorted(str((r["page_id"], r["payload_bytes"], r["payload_digest"], r["record_type"], r["refers_to"])) for r in warc.read_archives(directory).collect())
    assert got == brute_pages(rows)
    index = warc.CaptureIndex(directory)
    for url in {r[1] for r in rows}:
        want = sorted(str(p) for p, u, _ in rows if warc.url_key(u) == warc.url_key(url))
        assert sorted(str(r["page_id"]) for r in index.lookup(url)) == want
    assert [r["refers_to"] for r in index.lookup("https://b.org:8080/")] == [8]
    assert other in [r["payload"].decode() for r in index.lookup("http://[bad")]
    assert index.lookup("http://nowhere.example/") == []
    assert warc.archive_pages(spark, pages.limit(0)).count() == 0
    assert warc.url_key("http://www.x.co.uk/P") == "uk,co,x)/p"


def test_op10_equals_sql(spark):
    con = duckdb.connect()
    con.execute(f"create view pages as select * from '{LARGER}/pages.parquet'")
    want = con.execute(queries.OP10_SQL).fetchall()
    got = queries.op10_warc(spark, LARGER).collect()
    assert sorted(map(str, want)) == sorted(str(tuple(r)) for r in got)


# --- shared parts, SQL and the pipeline ----------------------------------------------------------


def test_components_of_chains_and_stars(spark):
    edges = [(i, i + 1) for i in range(100, 140)] + [(7, i) for i in range(1000, 1100)] + [(500, 501), (501, 500), (3, 3)]
    got = {r["node"]: r["component"] for r in connected_components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert all(got[i] == 100 for i in range(101, 141)) and all(got[i] == 7 for i in range(1000, 1100)) and got[501] == 500


def test_components_of_few_edges_are_one_task(spark):
    rng = np.random.default_rng(4)
    edges = [(int(a), int(b)) for a, b in rng.integers(-400, 400, (420, 2))] + [(i + 1, i) for i in range(900, 990)]
    df, sc = spark.createDataFrame(edges, "a long, b long"), spark.sparkContext
    sc.setJobGroup("few-edges", "components")
    try:
        got = {tuple(r) for r in connected_components(df).collect()}
        jobs = len(sc.statusTracker().getJobIdsForGroup("few-edges"))
    finally:
        sc.setLocalProperty("spark.jobGroup.id", None)
    assert got == {tuple(r) for r in connected_components(df, few=0).collect()} and (990, 900) in got
    assert jobs <= 8  # a round of stars alone takes more
    assert connected_components(df.limit(0)).count() == 0


def test_sql_of_mixing_and_substrings(spark):
    con = duckdb.connect()
    con.execute(f"create view documents as select * from '{SF}/documents.parquet'")
    for name in ("op6_mixing", "op8_substrings"):
        df = queries.queries()[name](spark, SF)
        cur = con.execute(queries.oracle_sql()[name])
        cols = [d[0] for d in cur.description]
        assert sorted(map(str, cur.fetchall())) == sorted(str(tuple(r[c] for c in cols)) for r in df.collect())


def test_pipeline_stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rows = {r["doc_id"]: r for r in docs.collect()}
    vocab = queries._tokenizer_assets.path("piece_bpe_32k.model")
    kept = quality_rules.measure_batch(docs.toPandas(), vocab, quality_rules.BANDS)
    ids = set(kept[kept.kept].doc_id)
    stage = dict(corpus_pipeline.STAGES)
    one = stage["quality rules"](spark, docs, SF)
    assert {r["doc_id"] for r in one.collect()} == ids and one.columns == docs.columns
    two = stage["near-duplicates"](spark, one, SF)
    left = {r["doc_id"] for r in two.collect()}
    assert left <= ids and {rows[i]["text"] for i in left} <= {rows[i]["text"] for i in ids}
    assert len({rows[i]["text"] for i in left}) == len(left)
    search = decontaminate.Searcher([(r["item_id"], r["text"]) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()])
    three = stage["decontamination"](spark, two, SF)
    clean = {r["doc_id"] for r in three.collect()}
    assert clean == {i for i in left if not search.search(rows[i]["text"])}
    four = stage["mixture"](spark, three, SF)
    drawn = {r["doc_id"] for r in four.collect()}
    assert drawn == {r["doc_id"] for r in mixing.mix(three, alpha=0.95).collect() if r["selected"]}
    assert 0.5 * len(clean) <= len(drawn) <= len(clean) and four.columns == docs.columns
    assert {r["doc_id"] for r in corpus_pipeline.run(spark, SF).collect()} == drawn
