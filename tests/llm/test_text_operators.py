"""Operators on texts against brute force, on small hand-made tables and on the smallest given ones."""

import hashlib
import io
import random
import re
import time
import zlib
from collections import Counter, defaultdict
from fractions import Fraction

import duckdb
import numpy as np
from summable import _tokenizer_assets
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from summable.llm import decontaminate, licenses, mixing, quality_rules, queries, simhash, substrings, token_store
from summable.llm.common import materialise, told_apart

SF = "/root/testdata/sf0.001"
BPE, PIECES = _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("piece_bpe_32k.model")
ODD = [None, "", " ", "  two  spaces ", "\n\n x\n", "a b\n c  d", "tab\tand  nbsp  wide", "<|endoftext|> it's  don't", "ß É \U0001f600 漢字", "x" * 3000, "one two three"]



def thue_morse(n, low="a", high="b"):
    return "".join((low, high)[bin(i).count("1") % 2] for i in range(n))


#: Words that every polynomial hash modulo a power of two confuses, short prefixes of one another, and added tokens.
TWINS = [f"{lead} {thue_morse(n, *kind)} end" for n in (1024, 2048) for kind in ("ab", "ba") for lead in ("x", "")]
TWINS += ["abcdefgh abcdefgh\0 abcdefgh\0\0", "sixteen-bytes-16 sixteen-bytes-16\0 seventeen-bytes17", "hello <|endoftext|> world", "a<|endoftext|>b <|endoftext|>"]
DOC = "doc_id long, text string, lang string, source string, n_chars long, fp string, kept string"
CLASHING = ("_id", "_h", "component_id", "key", "probability", "topic", "text_hash", "shard", "n_words", "score", "label", "anchor")


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empties, repeats, ties, a long text, and columns whose names clash with results."""
    rows = [(i, t, "en" if i % 2 else None, None if i % 3 else "s", None, "f", "k") for i, t in enumerate(ODD)]
    rows += [(3, ODD[3], None, None, 1, None, None), (3, "other text", "de", "s", 1, None, None), (None, "no id here", "en", "s", 1, None, None)]
    rows += [(50, "word " * 20_000, "en", "s", 1, None, None)]
    return spark.createDataFrame(rows, DOC).withColumns({c: F.lit(c) for c in CLASHING})


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


@pytest.fixture(scope="module")
def texts():
    return dict(duckdb.sql(f"select doc_id, text from '{SF}/documents.parquet'").fetchall())


def ascii_words(text):
    return [w for w in re.split("[ \t\n\x0b\x0c\r]+", text or "") if w]


# --- 1: token ids --------------------------------------------------------------------------------


def reference_ids(text):
    from tokenizers import Tokenizer

    tok = reference_ids.tok = getattr(reference_ids, "tok", None) or Tokenizer.from_file(BPE)
    return tok.encode(text or "", add_special_tokens=False).ids + [0]


def test_words_encode_as_whole_texts():
    enc = token_store.WordEncoder(BPE)
    alphabet = [" ", "  ", "\n", "\t", "a", "the", "'s", "1", "!", "É", " ", "漢", "\x1c", "<|endoftext|>", "<|endof", "text|>"]
    rng = random.Random(3)
    texts = [t or "" for t in ODD] + TWINS + ["".join(rng.choices(alphabet, k=rng.randrange(1, 14))) for _ in range(3000)]
    ids, lengths = enc.encode(texts, 0)
    at = 0
    for t, n in zip(texts, lengths.tolist(), strict=True):
        assert ids[at: at + n].tolist() == reference_ids(t), repr(t)
        at += n


@given(st.lists(st.integers(0, 2**32 - 1), max_size=700), st.integers(0, 4))
@settings(max_examples=60, deadline=None)
def test_blocks_round_trip(values, narrow):
    ids = np.array(values, np.uint32) >> np.uint32(narrow * 7)
    out = io.BytesIO()
    w = token_store.ShardWriter(out)
    cut = len(ids) // 3
    w.add([1, None, 7], np.array([cut, 0, len(ids) - cut]), ids)
    w.close()

    class File(io.BytesIO):
        def size(self):
            return len(self.getvalue())

    r = token_store.ShardReader(File(out.getvalue()))
    got = dict(r.documents())
    assert got[0].tolist() == ids[:cut].tolist() and len(got[1]) == 0 and got[2].tolist() == ids[cut:].tolist()
    if cut:
        assert r.document(0).tolist() == ids[:cut].tolist()
    assert r.present.tolist() == [1, 0, 1]


def test_op1(spark, docs, texts, odd):
    got = {r["doc_id"]: r for r in queries.op1_token_ids(spark, SF).collect()}
    at = 0
    for i in sorted(texts):
        ids = np.array(reference_ids(texts[i]), "<u4")
        assert tuple(got[i]) == (i, at, len(ids), zlib.crc32(ids.tobytes()))
        at += len(ids)
    rows = token_store.token_ids(spark, odd, BPE).collect()
    want = Counter((r["doc_id"], zlib.crc32(np.array(reference_ids(r["text"]), "<u4").tobytes())) for r in odd.collect())
    assert Counter((r["doc_id"], r["ids_crc32"]) for r in rows) == want
    ordered = sorted(rows, key=lambda r: r["start"])
    assert [r["doc_id"] is None for r in ordered] == [True] + [False] * (len(rows) - 1)
    assert token_store.token_ids(spark, odd.limit(0), BPE).count() == 0


# --- 2: decontamination --------------------------------------------------------------------------


def edit_to_substring(item, line):
    best = list(range(len(item) + 1))
    least = best[-1]
    for c in line:
        row = [0]
        for i, x in enumerate(item):
            row.append(min(row[-1] + 1, best[i + 1] + 1, best[i] + (x != c)))
        best = row
        least = min(least, best[-1])
    return least


def test_bit_parallel_distance_is_exact():
    rng = random.Random(4)
    for _ in range(300):
        item = "".join(rng.choices("abc ", k=rng.randrange(1, 90))).strip() or "a"
        line = "".join(rng.choices("abc ", k=rng.randrange(0, 120)))
        assert decontaminate.Pattern(item, 3).best(line)[0] == edit_to_substring(item, line)


def test_op2_catches_edits_within_the_budget(spark, odd):
    rng = random.Random(5)
    items = ["".join(rng.choices("abcdefgh ", k=n)).strip() for n in (60, 150, 300)]
    rows = []
    for i in range(60):
        item = items[i % 3]
        k = decontaminate.budget(len(decontaminate.normalise(item)))
        text, edits = list(item), i % (k + 3)
        for _ in range(edits):
            at = rng.randrange(len(text))
            text[at: at + 1] = rng.choice([[], ["z"], ["z", text[at]]])
        rows.append((i, "Some Words before. " + "".join(text) + " and after"))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    it = spark.createDataFrame([*enumerate(items), (9, None), (10, "")], "item_id long, text string")
    got = {(r["doc_id"], r["item_id"]): r["distance"] for r in decontaminate.leaks(df, it).collect()}
    want = {}
    for d, t in rows:
        for j, item in enumerate(items):
            n = decontaminate.normalise(item)
            dist = edit_to_substring(n, decontaminate.normalise(t))
            if dist <= decontaminate.budget(len(n)):
                want[d, j] = dist
    assert got == want and len(want) >= 20
    blocks = {(r["doc_id"], r["item_id"]): r["distance"] for r in decontaminate.leaks(df, it, limit=100).collect()}
    assert blocks == want
    assert {r["doc_id"] for r in decontaminate.clean(df, it, limit=100).collect()} == {d for d, _ in rows} - {d for d, _ in want}
    assert decontaminate.clean(odd, it).count() == odd.count()
    assert decontaminate.leaks(odd, it.limit(0)).count() == 0


def sellers(item, line):
    """Smallest edit distance of ``item`` to a part of ``line``, by whole rows of the table."""
    line = np.frombuffer(line.encode("utf-32-le"), np.uint32)
    step = np.arange(len(line) + 1)
    row = np.zeros(len(line) + 1, np.int64)
    for c in item:
        best = np.minimum(row + 1, np.concatenate([[row[0] + 1], row[:-1] + (line != ord(c))]))
        row = np.minimum.accumulate(best - step) + step
    return int(row.min())


def test_op2_finds_just_what_brute_force_finds(spark, texts):
    """On given texts: no item is missed, and none is reported that is further than its budget."""
    items = duckdb.sql(f"select item_id, text from '{SF}/benchmark.parquet'").fetchall()[:40]
    rows = [(d, t) for d, t in texts.items() if t and len(t) < 3000]
    got = {(r["doc_id"], r["item_id"]): r["distance"] for r in decontaminate.leaks(spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")).collect()}
    want = {}
    for d, t in rows:
        line = decontaminate.normalise(t)
        for i, x in items:
            n = decontaminate.normalise(x)
            if (dist := sellers(n, line)) <= decontaminate.budget(len(n)):
                want[d, i] = dist
    assert got == want


def test_op2_short_items_are_words_and_texts(spark):
    items = [(1, "a"), (2, "Yes"), (3, "the quick fox"), (4, "seven score years")]
    rows = [(1, "he said yesterday"), (2, "yes"), (3, "YES!"), (4, "see the quick fox."), (5, "bathe quick foxes"), (6, "a seven score years"), (7, "a")]
    df, it = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    got = {(r["doc_id"], r["item_id"]): r["position"] for r in decontaminate.leaks(df, it).collect()}
    assert got == {(2, 2): 3, (3, 2): 3, (4, 3): 17, (6, 4): 19, (7, 1): 1}
    assert {r["doc_id"] for r in decontaminate.clean(df, it).collect()} == {1, 5}


def test_op2_on_given_tables(spark, texts):
    items = duckdb.sql(f"select item_id, text from '{SF}/benchmark.parquet'").fetchall()
    got = {(r["doc_id"], r["item_id"]) for r in queries.op2_decontaminate(spark, SF).collect()}
    n = decontaminate.normalise
    assert got >= {(d, i) for d, t in texts.items() for i, x in items if n(x) in n(t)}


# --- 5: quality rules ----------------------------------------------------------------------------


def base_measures(text):
    w = ascii_words(text)
    grams = Counter(tuple(w[i: i + 3]) for i in range(len(w) - 2))
    hit = set()
    for i in range(len(w) - 2):
        if grams[tuple(w[i: i + 3])] > 1:
            hit |= {i, i + 1, i + 2}
    lines, dup = set(), 0
    for x in (text or "").split("\n"):
        if ascii_words(x):
            dup += x in lines
            lines.add(x)
    n = len(w)
    return n, sum(map(len, w)), sum((text or "").count(c) for c in "#*$%&|<>"), dup, len(hit), n < 50 or 100 * len(hit) > 50 * n


def test_op5(spark, texts, odd):
    for r in queries.op5_quality_rules(spark, SF).collect():
        assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"], r["base_failed"]) == base_measures(texts[r["doc_id"]])
        assert not (r["kept"] and r["base_failed"])
    rows = quality_rules.rules(odd, PIECES).collect()
    want = Counter((r["doc_id"], *base_measures(r["text"])) for r in odd.collect())
    assert Counter((r["doc_id"], r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"], r["base_failed"]) for r in rows) == want
    assert quality_rules.rules(odd.limit(0), PIECES).count() == 0
    assert set(quality_rules.keep(odd, PIECES).columns) == set(odd.columns)


def test_fertility_is_the_vocabularys(texts):
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=PIECES)
    fert = quality_rules.Fertility(PIECES)
    for t in list(texts.values())[:20]:
        words = t.encode().split()
        n, fallback, entropy = fert.measure(fert.index([words]))
        ids = [i for w in words for i in sp.encode(w.decode())]
        p = np.array(list(Counter(ids).values())) / len(ids)
        assert n == len(ids) and fallback == sum(map(sp.is_byte, ids))
        assert entropy == pytest.approx(float(-(p * np.log2(p)).sum()))
    assert quality_rules.main_script("привет мир") == "cyrillic" and quality_rules.main_script("漢字 a") == "cjk"


# --- 6: mixing -----------------------------------------------------------------------------------


def expected_shares(rows, margin):
    out = Counter()
    for r in rows:
        out[r[margin]] += r["n_tokens"] * r["probability"]
    total = sum(out.values())
    return {k: v / total for k, v in out.items()}


def test_op6_holds_its_marginals(spark, odd):
    rng = random.Random(6)
    rows = [(i, "w " * rng.randrange(1, 60), rng.choice("abc"), rng.choice(["x", "y"])) for i in range(500)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string, lang string")
    cells = mixing.measure(df).groupBy(*mixing.MARGINS).sum("n_tokens").withColumnRenamed("sum(n_tokens)", "n")
    goal = {"source": {"a": 0.5, "b": 0.3, "c": 0.2}, "lang": {"x": 0.6, "y": 0.4}}
    got = mixing.mix(df, goal, share=0.5).collect()
    tokens = sum(r["n_tokens"] for r in got)
    assert sum(r["n_tokens"] * r["probability"] for r in got) == pytest.approx(0.5 * tokens, rel=1e-4)
    for m, target in goal.items():
        assert expected_shares(got, m) == pytest.approx(target, rel=1e-3)
    assert sum(r["n_tokens"] for r in got if r["selected"]) == pytest.approx(0.5 * tokens, rel=0.15)
    same = {r["doc_id"] for r in mixing.select_documents(df, goal, share=0.5).collect()}
    assert same == {r["doc_id"] for r in got if r["selected"]}
    with pytest.raises(ValueError):
        mixing.mix(df, goal, share=0.9)
    one = {tuple(r[m] for m in mixing.MARGINS): r["given"] for r in mixing.raked_cells(cells, goal, share=0.5).collect()}
    joined = {tuple(r[m] for m in mixing.MARGINS): r["given"] for r in mixing.raked_cells(cells, goal, share=0.5, rounds=8, most=0).collect()}
    assert joined == pytest.approx(one, rel=1e-3)
    assert mixing.mix(odd).count() == odd.count() and mixing.mix(odd.limit(0)).count() == 0
    assert set(mixing.select_documents(odd).columns) == set(odd.columns)
    counted = mixing.mix(df, goal, share=0.5, tokens=F.lit(3), topic=F.lit("t")).collect()
    assert {(r["n_tokens"], r["topic"]) for r in counted} == {(3, "t")} and expected_shares(counted, "source") == pytest.approx(goal["source"], rel=1e-3)


def test_op6_holds_the_targets_of_the_given_tables(spark):
    """Expected tokens within one hundredth of natural shares to the power 0.7, computed here."""
    rows = mixing.mix(spark.read.parquet("/root/testdata/sf0.01/documents.parquet")).collect()
    for m in mixing.MARGINS:
        natural = Counter()
        for r in rows:
            natural[r[m]] += r["n_tokens"]
        raw = {k: v**0.7 for k, v in natural.items() if v}
        assert expected_shares([r for r in rows if r["n_tokens"]], m) == pytest.approx({k: v / sum(raw.values()) for k, v in raw.items()}, rel=0.01)


def test_op6_uses_no_python_workers(docs):
    plan = mixing.measure(docs)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan


# --- 7: licences ---------------------------------------------------------------------------------

LICENSE_WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def base_places(text):
    w = LICENSE_WORD.findall((text or "").translate(str.maketrans(licenses.UPPER, licenses.LOWER)))
    out = []
    for phrase, label in licenses.BASE.items():
        k = phrase.split()
        out += [(i, label) for i in range(len(w) - len(k) + 1) if w[i: i + len(k)] == k]
    starts = [i for i, _ in out]
    return len(w), len(out), min(starts, default=None), max(starts, default=None), ",".join(sorted({x for _, x in out}))


def test_op7(spark, texts, odd):
    for r in queries.op7_licenses(spark, SF).collect():
        assert (r["n_words"], r["n_base"], r["first_word"], r["last_word"], r["base_labels"]) == base_places(texts[r["doc_id"]])
        assert set(filter(None, r["base_labels"].split(","))) <= set(r["labels"].split(",")) and 0 <= r["score"] < 1
    rows = licenses.scan(odd).collect()
    assert Counter((r["doc_id"], r["n_words"]) for r in rows) == Counter((r["doc_id"], base_places(r["text"])[0]) for r in odd.collect())


def brute_detections(text, rule_set):
    line = " " + " ".join(LICENSE_WORD.findall(text.translate(str.maketrans(licenses.UPPER, licenses.LOWER)))) + " "
    found = set()
    for r in rule_set:
        if any(k in line for k in r.keywords):
            for m in re.finditer(f"(?<= )(?:{r.pattern})(?= )", line):
                b = line.count(" ", 0, m.start()) - 1
                found.add((b, b + m.group().count(" ") + 1, r.priority, r.label))
    keep = [d for d in found if not any(o[0] <= d[0] and o[1] >= d[1] and (o[2] > d[2] or o[2] == d[2] and (o[0] < d[0] or o[1] > d[1])) for o in found)]
    return sorted(keep)


def test_op7_long_texts_cost_in_proportion(spark):
    import time

    def seconds(times):
        df = spark.createDataFrame([(1, "mit license apache license version 2 0 " * times)], "doc_id long, text string")
        began = time.time()
        r = licenses.scan(df).first()
        assert r["n_base"] == 2 * times and r["base_labels"] == "apache,mit"
        assert (r["first_word"], r["last_word"]) == (0, 7 * times - 5)
        return time.time() - began

    seconds(10)
    least = seconds(10)
    assert seconds(8000) - least < 8 * max(1.0, seconds(1000) - least)


def test_op7_signatures_hold_their_keywords():
    """Whatever a hand-written signature matches holds one of its keywords, tried on its own literal readings."""
    for label, _, pattern, keys in licenses.SINGLE:
        plain = re.sub(r"\(\?:([^()|]*)(?:\|[^()]*)?\)[?*]?", r"\1", pattern.replace(r"(?:\S+ ){1,15}?", "x ").replace(r"(?:\S+ ){1,12}?", "x ").replace(r"(?:\S+ ){1,20}?", "x "))
        plain = re.sub(r"\[(.)[^]]*\]", r"\1", re.sub(r"\\[dw]\+?", "1", plain)).replace("s?", "s").replace(" ?", " ").split("|")[0].strip()
        line = " " + re.sub(" +", " ", plain.replace("?", "").replace("(", "").replace(")", "")) + " "
        if re.search(f"(?<= )(?:{pattern})(?= )", line):
            assert any(k in line for k in keys), (label, line, keys)


def test_op7_signatures_and_suppression(spark):
    cases = [
        "Licensed under the Apache License, Version 2.0; and MIT LICENSE mit license", "released under CC BY-NC-SA 4.0, or CC BY.", "GNU General Public License version 3 or any later version. gnu general public license",
        "Redistribution and use in source and binary forms ... Neither the name of the ACME Corp nor the names of its contributors may be used to endorse or promote products", "http://creativecommons.org/licenses/by-nc-sa/4.0/ and Business Source License", "text text text",
        "SPDX-License-Identifier: GPL-2.0-only", "Permission is hereby granted, free of charge, to any person obtaining a copy of MIT License", "nothing to see", "mitmit license xmit license", "gnu lesser general public license v2.1", "apache license apache license apache license",
    ]
    rule_set = licenses.rules()
    assert len(rule_set) >= 200
    df = spark.createDataFrame([(i, t) for i, t in enumerate(cases)], "doc_id long, text string")
    for r in licenses.scan(df).collect():
        got = sorted((d["b"], d["e"], d["p"], d["l"]) for d in r["detections"])
        assert got == brute_detections(cases[r["doc_id"]], rule_set), cases[r["doc_id"]]
        assert (r["n_words"], r["n_base"], r["first_word"], r["last_word"], r["base_labels"]) == base_places(cases[r["doc_id"]])
    plan = licenses.scan(df)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan


# --- 8: repeated substrings ----------------------------------------------------------------------


def kept_words(rows, window):
    words = [ascii_words(t) for _, t in rows]
    seen = Counter(tuple(w[j: j + window]) for w in words for j in range(len(w) - window + 1))
    out = Counter()
    for (d, _), w in zip(rows, words, strict=True):
        gone = set()
        for j in range(len(w) - window + 1):
            if seen[tuple(w[j: j + window])] > 1:
                gone |= set(range(j, j + window))
        kept = " ".join(x for i, x in enumerate(w) if i not in gone)
        out[d, len(w), len(gone), hashlib.sha256(kept.encode()).hexdigest()] += 1
    return out


@pytest.mark.parametrize("hot", [1000, 2, 8])
def test_op8_against_brute_force(spark, hot):
    rng = random.Random(8)
    passage = [rng.choice("abcdefghij") * rng.randrange(1, 3) for _ in range(60)]
    rows = []
    for i in range(80):
        w = [rng.choice("abcdefghijklmnop") for _ in range(rng.randrange(0, 60))]
        if i % 3 == 0:
            a = rng.randrange(40)
            w[len(w) // 2: len(w) // 2] = passage[a: a + rng.randrange(3, 30)]
        rows.append((i, " ".join(w)))
    rows += [(90, "x " * 60), (91, "a b c " * 20), (92, rows[3][1]), (92, rows[3][1]), (93, None), (94, ""), (None, " ".join(passage[:30]))]
    # different words that a polynomial hash takes for one, in texts that are equal but for them
    rows += [(100 + i, " ".join(["p q r s t u v w", thue_morse(2048, *kind), "q r s t u v w p"])) for i, kind in enumerate(("ab", "ba"))]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = Counter(tuple(r) for r in substrings.remove_repeats(df, window=8, gram=3, hot=hot).collect())
    assert got == kept_words(rows, 8)


def test_hot_pieces_are_told_apart_where_they_are(spark):
    rows = [(k, a, a) for k, n in ((1, 5), (2, 6), (None, 7), (3, 40)) for a in range(n)]
    few, many = substrings.split_hot(spark.createDataFrame(rows, "deal long, seg_a long, seg_b long"), "deal", 5)
    assert Counter(r["deal"] for r in few.collect()) == {1: 5, None: 7} and Counter(r["deal"] for r in many.collect()) == {2: 6, 3: 40}
    assert "BroadcastHashJoin" in few._jdf.queryExecution().executedPlan().toString()


def test_reports_go_back_to_what_holds_their_pieces_without_copies(spark):
    # piece 0 stands in 50 others, so it is broadcast; pieces 1-20 in two each; of piece 99 there is no report
    stands = [(0, 100 + i, i) for i in range(50)] + [(k, 200 + k + d, 3) for k in range(1, 21) for d in (0, 1)] + [(99, 300, 5)]
    finer = spark.createDataFrame([(k, -k, a, -a, a % 7, shift) for k, a, shift in stands], "seg_a long, seg_b long, in_a long, in_b long, in_n long, shift int")
    reports = spark.createDataFrame([(k, -k, [0, k], 50 if k == 0 else 2) for k in range(21)], "seg_a long, seg_b long, found array<int>, n long")
    out = substrings.found_in(finer, reports)
    want = {}
    for k, a, shift in stands:
        if k < 99:
            want.setdefault((a, -a, a % 7), []).append((shift, k + shift))
    got = {(r["seg_a"], r["seg_b"], r["n"]): sorted(zip(r["found"][::2], r["found"][1::2], strict=True)) for r in out.collect()}
    assert got == {k: sorted(v) for k, v in want.items()}
    assert "Generate" not in out._jdf.queryExecution().executedPlan().toString()


def test_op8_deletes_what_a_step_shuffled(spark):
    def shuffled():
        files = spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().getAllFiles().mkString("\n")
        return {f for f in files.splitlines() if f.endswith(".data") and "shuffle_" in f}

    before, setting = shuffled(), spark.conf.get(substrings.CLEAN, None)
    out = substrings.step(spark.range(5000).groupBy((F.col("id") % 1000).alias("k")).count(), "t")
    for _ in range(50):  # workers are told and do not answer
        if not (left := shuffled() - before):
            break
        time.sleep(0.1)
    assert not left and out.count() == 1000 and spark.conf.get(substrings.CLEAN, None) == setting


@pytest.mark.parametrize("size", [2, 4, 5, 17, 300])
def test_ranks_count_symbols_before_positions(size):
    symbols = np.random.default_rng(size).integers(0, size, 500)
    tree, at, none = substrings.WaveletTree(symbols, size), np.arange(501), np.zeros(501, np.int64)
    for c in range(0, size, 7):
        symbol = np.full(501, c)
        assert (tree.ranks(symbol, at) - tree.ranks(symbol, none) == np.concatenate([[0], np.cumsum(symbols == c)])).all()


def test_rows_are_told_apart_by_a_map_of_bits(spark):
    rng = np.random.default_rng(8)
    keys = [int(x) for x in rng.integers(-(2**63), 2**63, 3000)] + [0, -1, 2**63 - 1, -(2**63), None]
    rows = spark.createDataFrame([(k, str(k)) for k in keys], "k long, name string")
    wanted = materialise(rows.where("k % 3 = 0").select("k"), "t")
    may, others = (x.collect() for x in told_apart(rows, "k", wanted))
    asked = {r["k"] for r in wanted.collect()}
    assert asked <= {r["k"] for r in may} and not asked & {r["k"] for r in others}
    assert sorted(map(str, may + others)) == sorted(map(str, rows.collect())) and len(may) < len(asked) + 40
    assert not told_apart(rows, "k", materialise(wanted.limit(0), "t"))[0].count()


def test_op8_leaves_texts_without_repeats_where_they_are(spark):
    rng = random.Random(12)
    lone = [" ".join(f"w{rng.randrange(10**6)}" for _ in range(60)) for _ in range(40)]
    docs = spark.createDataFrame(list(enumerate(lone + lone[:1])), "doc_id long, text string").coalesce(1)
    out = substrings.remove_repeats(docs)
    assert sorted((r["doc_id"], r["n_removed"]) for r in out.collect()) == [(i, 60 * (i in (0, 40))) for i in range(41)]
    assert "Union" in out._jdf.queryExecution().executedPlan().toString()


def test_op8_index_counts_by_backward_search():
    rng = np.random.default_rng(9)
    texts = [rng.integers(1, 4, int(n)) for n in rng.integers(6, 40, 30)]
    times = rng.integers(1, 3, 30)
    seen = Counter()
    for t, k in zip(texts, times, strict=True):
        for j in range(len(t) - 5):
            seen[tuple(t[j: j + 6])] += int(k)
    for t, at in zip(texts, substrings.repeated(texts, times, 4, 6), strict=True):
        assert at.tolist() == [j for j in range(len(t) - 5) if seen[tuple(t[j: j + 6])] > 1]
    assert substrings.intervals(np.array([1, 2, 3, 7, 9, 10])) == [1, 3, 7, 7, 9, 10]


def test_op8_on_given_tables_and_odd_rows(spark, texts, odd):
    got = Counter(tuple(r) for r in queries.op8_substrings(spark, SF).collect())
    assert got == kept_words(list(texts.items()), 35)
    rows = [(r["doc_id"], r["text"]) for r in odd.collect()]
    assert Counter(tuple(r) for r in substrings.remove_repeats(odd).collect()) == kept_words(rows, 35)
    assert substrings.remove_repeats(odd.limit(0)).count() == 0


# --- 9: SimHash ----------------------------------------------------------------------------------


def brute_fingerprint(text):
    import xxhash

    w = ascii_words((text or "").translate(str.maketrans(licenses.UPPER, licenses.LOWER)))
    sh = [" ".join(w[i: i + 3]) for i in range(max(1, len(w) - 2))] if w else []
    h = [xxhash.xxh64_intdigest(x.encode("utf-8"), 42) for x in sh]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def brute_components(fps, limit=2):
    parent = {f: f for f in fps}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    distinct = sorted(parent)
    for i, a in enumerate(distinct):
        for b in distinct[:i]:
            if (a ^ b).bit_count() <= limit:
                parent[find(a)] = find(b)
    return {f: find(f) for f in distinct}


def test_op9_on_given_tables(spark, texts):
    got = {r["doc_id"]: r for r in queries.op9_simhash(spark, SF).collect()}
    fps = {d: brute_fingerprint(t) for d, t in texts.items()}
    assert {d: int(r["fingerprint"], 16) for d, r in got.items()} == fps
    comp = brute_components(fps.values())
    first = {}
    for d in sorted(fps, reverse=True):
        first[comp[fps[d]]] = d
    assert {d: r["component_id"] for d, r in got.items()} == {d: first[comp[f]] for d, f in fps.items()}


@pytest.mark.parametrize("bucket", [16, 2])
def test_op9_links_lose_no_connection(spark, bucket):
    rng = random.Random(10)
    fps = set()
    for _ in range(12):
        base = rng.getrandbits(64)
        fps.add(base)
        for _ in range(30):  # a cloud around each, in chains and large buckets
            base_ = rng.choice(list(fps)[-5:])
            fps.add(base_ ^ (1 << rng.randrange(64)) ^ (rng.random() < 0.5) * (1 << rng.randrange(64)))
    df = spark.createDataFrame([(simhash.signed(f),) for f in fps], "fp long")
    edges = [(r["a"], r["b"]) for r in simhash.links(df, bucket).collect()]
    assert all(((a ^ b) & (2**64 - 1)).bit_count() <= 2 for a, b in edges)
    want = brute_components(fps)
    parent = {f: f for f in fps}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in edges:
        parent[find(a & (2**64 - 1))] = find(b & (2**64 - 1))
    assert {frozenset(f for f in fps if want[f] == r) for r in set(want.values())} == {frozenset(f for f in fps if find(f) == r) for r in {find(f) for f in fps}}


def test_op9_odd_rows_and_representatives(spark, odd):
    rows = simhash.near_duplicates(odd).collect()
    assert len(rows) == odd.count()
    zero = {r["doc_id"]: r["component_id"] for r in rows if r["fingerprint"] == "0" * 16}
    assert set(zero) == {0, 1, 2} and set(zero.values()) == {0}
    kept = simhash.representatives(odd)
    assert kept.columns == odd.columns
    parts = simhash.with_components(simhash.materialise(simhash.fingerprints(odd), "t")).select("c").distinct()
    assert kept.count() == parts.count()  # id 3 stands for two texts, so ids are fewer
    assert simhash.near_duplicates(odd.limit(0)).count() == 0


def test_representatives_of_rows_without_ids_or_with_equal_ids(spark):
    texts = [" ".join(random.Random(i).choices([f"v{j}" for j in range(999)], k=40)) for i in range(6)]
    rows = [(None, texts[0]), (None, texts[1]), (None, texts[1]), (7, texts[2]), (7, texts[3]), (None, texts[3]), (9, texts[4]), (8, texts[4])]
    df = spark.createDataFrame(rows, "doc_id int, text string")
    want = {(None, texts[0]), (None, texts[1]), (7, texts[2]), (7, texts[3]), (8, texts[4])}
    for similarity in (None, 0.8):
        kept = [tuple(r) for r in simhash.representatives(df, similarity=similarity).collect()]
        assert len(kept) == len(want) and set(kept) == want


def similar_groups(sets):
    """Smallest member of every group of sets that are linked at a Jaccard similarity of 0.8 or more."""
    first = {d: d for d in sets}

    def find(d):
        while first[d] != d:
            d = first[d]
        return d

    ids = sorted(sets)
    for i, a in enumerate(ids):
        for b in ids[:i]:
            if 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]):
                x, y = sorted((find(a), find(b)))
                first[y] = x
    return {find(d) for d in ids}


@pytest.mark.parametrize("crowd", [32, 3])
def test_similar_links_lose_no_group(spark, crowd):
    rng = random.Random(12)
    vocab, rows = [f"w{i}" for i in range(3000)], []
    frame = rng.choices(vocab, k=60)  # hot: 80 texts are this frame and words of their own, in chains of copies
    for i in range(80):
        w = frame + rng.choices(vocab, k=20 + 4 * (i % 8))
        for _ in range(3):
            rows.append((len(rows), " ".join(w)))
            at = rng.randrange(60, len(w))
            w = w[:at] + [rng.choice(vocab)] + w[at + 1:]
    sets = {d: set(simhash.shingle_hashes(t, 5).tolist()) for d, t in rows}
    df = spark.createDataFrame(rows, "doc_id long, text string")
    named = simhash.fingerprints(df, 3, 5).select("doc_id", "u")
    read = named.join(simhash.shingle_sets(df, 5).dropDuplicates(["u"]), "u").select("doc_id", "u", "s").toPandas()
    name = dict(zip(read["u"], read["doc_id"], strict=True))
    s = spark.createDataFrame([(int(u), [int(v) for v in x]) for u, x in zip(read["u"], read["s"], strict=True)], "u long, s array<long>")
    links = simhash.similar_links(s.select("u", "u").toDF("u", "c").distinct(), s, crowd=crowd).collect()
    assert all(5 * len(sets[name[a]] & sets[name[b]]) >= 4 * len(sets[name[a]] | sets[name[b]]) for a, b in links)
    first = {d: d for d in name.values()}

    def find(d):
        while first[d] != d:
            d = first[d]
        return d

    for a, b in links:
        x, y = sorted((find(name[a]), find(name[b])))
        first[y] = x
    assert {find(d) for d in first} == similar_groups({d: sets[d] for d in first})


def test_crowds_that_stay_apart_are_not_copied_by_the_square(spark):
    rng = random.Random(5)
    rows = [(t, 1000 * t + i, rng.randint(90, 100), rng.randint(0, 20), rng.choice([0, 0, 0, i])) for t in range(3) for i in range(1, 700)]
    rows += [(3, 5000 + i, 100, 20, i) for i in range(700)]  # 80 left of 100 each: 80 / 120 is too little for all
    crowds = materialise(spark.createDataFrame(rows, "t long, u long, n int, i int, g long"), "crowds")
    limit = Fraction("0.8")

    def pairs(rows):
        return {(a[0], *sorted((a[1], b[1]))) for a in rows for b in rows if a[0] == b[0] and a[4] != b[4] and 9 * min(a[2] - a[3], b[2] - b[3]) >= 4 * (a[2] + b[2])}

    wanted = pairs(rows)
    kept = simhash.within_reach(crowds, limit)
    held = {tuple(r) for r in kept.collect()}
    assert {(t, u) for t, *both in wanted for u in both} <= {r[:2] for r in held} and not [r for r in held if r[0] == 3]
    dealt, copied = (x.collect() for x in simhash.dealt_crowds(kept, 4))
    at = defaultdict(list)
    for y in copied:
        at[y["t"], y["salt"]].append(y)
    met = {(x["t"], *sorted((x["u"], y["u"]))) for x in dealt for y in at[x["t"], x["salt"]] if x["g"] != y["g"]}
    assert wanted <= met and len(dealt) == len(held)
    assert len(copied) <= sum(k * (k ** 0.5 + 1) for k in Counter(r[0] for r in held).values())


def test_similar_texts_are_found_and_others_left(spark):
    rng = random.Random(11)
    vocab = [f"w{i}" for i in range(4000)]
    rows, near = [], []
    for i in range(300):
        w = rng.choices(vocab, k=300)
        rows.append((2 * i, " ".join(w)))
        if i % 3 == 0:  # six changed words leave a Jaccard similarity of about 0.82
            for at in rng.sample(range(300), 6):
                w[at] = rng.choice(vocab)
            rows.append((2 * i + 1, " ".join(w)))
            near.append(2 * i + 1)
    df = spark.createDataFrame(rows, "doc_id long, text string")
    sets = {d: set(simhash.shingle_hashes(t, 5).tolist()) for d, t in rows}
    wanted = [d for d in near if len(sets[d] & sets[d - 1]) / len(sets[d] | sets[d - 1]) >= 0.8]
    kept = {r["doc_id"] for r in simhash.representatives(df).collect()}
    assert {d for d, _ in rows if d % 2 == 0} <= kept
    assert len([d for d in wanted if d not in kept]) >= 0.9 * len(wanted) > 20
    assert kept <= {r["doc_id"] for r in simhash.representatives(df, similarity=None).collect()}


def test_sets_are_made_where_they_are_read(spark):
    docs = spark.createDataFrame([(i, " ".join(f"w{i % 3 * j}" for j in range(12))) for i in range(9)] + [(9, None)], "doc_id long, text string")
    sets = simhash.shingle_sets(docs, 5)
    plain = spark.createDataFrame([tuple(r) for r in sets.collect()], sets.schema)
    common, t = simhash.frequent_shingles(sets), Fraction(4, 5)
    made, read = (simhash.prefixes(x, common, t) for x in (sets, plain))
    assert made._jdf.queryExecution().executedPlan().toString().count("MapInPandas") == 1
    assert set(map(tuple, made.collect())) == set(map(tuple, read.collect())) != set()


def test_only_texts_of_the_similarity_are_grouped(spark):
    rng = random.Random(13)
    vocab = [f"w{i}" for i in range(4000)]
    rows, stay = [], set()
    for i in range(120):
        w = rng.choices(vocab, k=300)
        rows.append((2 * i, " ".join(w)))
        for at in rng.sample(range(300), 5 + i % 6):  # about 0.71 to 0.85
            w[at] = rng.choice(vocab)
        rows.append((2 * i + 1, " ".join(w)))
    sets = {d: set(simhash.shingle_hashes(t, 5).tolist()) for d, t in rows}
    fps = {d: brute_fingerprint(t) for d, t in rows}
    linked = {d for d, _ in rows if d % 2 and ((fps[d] ^ fps[d - 1]).bit_count() <= 2 or 5 * len(sets[d] & sets[d - 1]) >= 4 * len(sets[d] | sets[d - 1]))}
    kept = {r["doc_id"] for r in simhash.representatives(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert 20 < len(linked) < 100 and kept == {d for d, _ in rows} - linked
