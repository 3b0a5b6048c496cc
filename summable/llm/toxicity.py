"""Toxicity by two class-conditional Kneser-Ney models over words.

A word's context is its document: counts are numbers of documents, so a text that repeats itself counts
once. A class's own discounted counts back off to counts that both classes share (in how many documents of
either class the word stands), so an expression that is rare in both gets the same ratio as one that was
never seen and does not move a score. What is compared are length-normalised log-likelihoods: of the whole
text, and of every passage of ``WINDOW`` words, whose largest difference is the passage evidence. A
logistic curve over both, fitted to training rows, turns them into a score.

Histories of one and more words, and of three characters, were measured on held-out rows in place of
this model and found fewer toxic texts: a class with few texts has few histories, and their weights drown
the words' own.

Counts cover all training rows. The model is a table in shared storage, made with built-in functions, in
pages of at most about ``PAGE`` words; it holds the words with more than ``DISCOUNT`` documents in a class,
for all others the ratio is one constant. A worker keeps a model of one page; of several it loads one after
another for each chunk of texts, so the model may grow beyond a worker's memory and nothing else changes.

Labels are learnt from rows with ``crc32(doc_id) % 5 <> 0``. The curve is fitted to remainder 4 by a model
that counts 1 to 3, so it sees evidence of texts that are not in the counts; the scores come from a model
that counts 1 to 4. Labels, lang, source and id are no inputs of a score.

Words are runs of letters and digits after lower-casing; every character of the scripts written without
spaces from U+3000 to U+9FFF is a word of its own.

Defined cases: null and empty texts have evidence zero; a null id is held out; several labels of one
id count as toxic if any is; without training rows of both classes every score is the toxic share; a text
of fewer words than a passage has their sum over the passage's length.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import discard, filesystem, held, materialise, mixed, release, shared_dir, word_keys

DISCOUNT = 3
WINDOW = 2
PAGE = 4_000_000
CHUNK = 16_000_000  # characters scored together
BINS = 256
LOW, HIGH = -8.0, 8.0
FOLDS = 5


def fold(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % FOLDS, F.lit(0))


def held_out(doc_id: Column) -> Column:
    return fold(doc_id) == 0


# --- words ---------------------------------------------------------------------------------------

_LETTER = np.array([chr(b).isalnum() if b < 128 else b != 255 for b in range(256)])


def word_hashes(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """(a 64-bit hash of every word, the number of its text), in order."""
    joined = b"\xff".join([t.lower().encode("utf-8", "surrogatepass") for t in texts]) + b"\xff"
    buffer = np.frombuffer(joined, np.uint8)
    letter = _LETTER[buffer]
    for lead, size in ((0xC2, 2), (0xE2, 3)):  # signs and punctuation of U+0080 to U+00BF and U+2000 to U+2FFF
        at = np.flatnonzero(buffer == lead)
        for i in range(size):
            letter[at + i] = False
    alone = np.flatnonzero((buffer >= 0xE3) & (buffer <= 0xE9))
    begin = letter & ~np.concatenate([[False], letter[:-1]])
    begin[alone] = True
    begin[alone + 3] |= letter[alone + 3]
    start = np.flatnonzero(begin)
    cuts = np.flatnonzero(begin | ~letter)
    end = cuts[np.searchsorted(cuts, start, "right")]
    return mixed(*word_keys(buffer, start, end)).view(np.int64), np.searchsorted(np.flatnonzero(buffer == 255), start)


COUNTS = "key long, toxic long, ordinary long, toxic_last long, ordinary_last long"


def count_words(rows: DataFrame) -> DataFrame:
    """In how many documents of ``rows(text, label, last)`` each word stands, by label and by whether the
    row is of the last fold: pre-aggregated in each batch, then summed."""

    def run(batches):
        release()
        for batch in batches:
            kept = batch[batch["text"].notna()]
            kind = 2 * kept["last"].to_numpy(bool) + ~kept["label"].to_numpy().astype(bool)
            key, owner = word_hashes(kept["text"].tolist())
            order = np.lexsort((owner, key))
            key, owner = key[order], owner[order]
            once = np.ones(len(key), bool)
            once[1:] = (key[1:] != key[:-1]) | (owner[1:] != owner[:-1])
            words, number = np.unique(key[once], return_inverse=True)
            n = np.bincount(4 * number.reshape(-1) + kind[owner[once]], minlength=4 * len(words)).reshape(-1, 4)
            yield pd.DataFrame({"key": words, "toxic": n[:, 0], "ordinary": n[:, 1], "toxic_last": n[:, 2], "ordinary_last": n[:, 3]})

    columns = ("toxic", "ordinary", "toxic_last", "ordinary_last")
    return rows.mapInPandas(run, COUNTS).groupBy("key").agg(*[F.sum(c).alias(c) for c in columns])


# --- model ---------------------------------------------------------------------------------------


class Model:
    """A written table (page, key, diff), its number of pages, and the ratio of all words that it lacks."""

    def __init__(self, path: str, pages: int, base: float):
        self.path, self.pages, self.base = path, pages, base

    def page(self, i: int) -> Lookup:
        import pyarrow.dataset as ds

        fs, place = filesystem(f"{self.path}/page={i}")
        data = ds.dataset(place, filesystem=fs, format="parquet").to_table(["key", "diff"])
        return Lookup(data["key"].to_numpy(), data["diff"].to_numpy())

    def __call__(self, keys: np.ndarray) -> np.ndarray:
        """Differences of the words' log-probabilities, toxic less ordinary."""
        out = np.full(len(keys), self.base, np.float32)
        for i in range(self.pages):
            table = held(("toxic", self.path), lambda: self.page(0)) if self.pages == 1 else self.page(i)
            value, found = table(keys)
            out[found] = value[found]
        return out


def fit_model(counts: DataFrame, toxic: Column, ordinary: Column, page: int = PAGE) -> Model:
    """The model of ``counts`` with the two classes' numbers of documents."""
    own = counts.select("key", toxic.cast("double").alias("t"), ordinary.cast("double").alias("o"))
    least = lambda c: F.sum(F.least(F.col(c), F.lit(float(DISCOUNT))))
    kept = (F.col("t") > DISCOUNT) | (F.col("o") > DISCOUNT)
    n = own.agg(F.sum("t").alias("t"), F.sum("o").alias("o"), least("t").alias("dt"), least("o").alias("do"), F.count_if(kept).alias("k")).first()
    if not (n["t"] and n["o"]):
        return Model("", 0, 0.0)
    back = {"t": n["dt"] / n["t"], "o": n["do"] / n["o"]}
    shared = (F.col("t") + F.col("o")) / (n["t"] + n["o"])
    logp = lambda c: F.log(F.greatest(F.col(c) - DISCOUNT, F.lit(0.0)) / n[c] + back[c] * shared)
    pages = -(-n["k"] // page)
    path = shared_dir(counts.sparkSession, "toxic-model")
    table = own.where(kept).select("key", (logp("t") - logp("o")).cast("float").alias("diff"), F.pmod(F.xxhash64("key"), F.lit(max(1, pages))).alias("page"))
    table.write.partitionBy("page").parquet(path)
    return Model(path, pages, float(np.log(back["t"] / back["o"])))


class Lookup:
    """Open-addressing table over arrays."""

    def __init__(self, keys: np.ndarray, values: np.ndarray):
        self.bits = max(4, int(np.ceil(np.log2(4 * len(keys) + 1))))
        self.keys, self.values = np.full(1 << self.bits, -1, np.int64), np.zeros(1 << self.bits, np.float32)
        todo, step = np.arange(len(keys)), 0
        while len(todo):
            slot = self._slot(keys[todo], step)
            free = self.keys[slot] == -1
            _, first = np.unique(np.where(free, slot, -1 - np.arange(len(slot))), return_index=True)
            placed = np.zeros(len(todo), bool)
            placed[first] = free[first]
            self.keys[slot[placed]], self.values[slot[placed]] = keys[todo[placed]], values[todo[placed]]
            todo, step = todo[~placed], step + 1

    def _slot(self, keys: np.ndarray, step: int) -> np.ndarray:
        h = (keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - self.bits)
        return (h.astype(np.int64) + step) & ((1 << self.bits) - 1)

    def __call__(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(values, found); absent keys have zero."""
        slot = self._slot(keys, 0)
        held = self.keys[slot]
        found = held == keys
        out = np.where(found, self.values[slot], np.float32(0))
        todo, step = np.flatnonzero(~found & (held != -1)), 1
        while len(todo):
            slot = self._slot(keys[todo], step)
            held = self.keys[slot]
            same = held == keys[todo]
            out[todo[same]] = self.values[slot[same]]
            found[todo[same]] = True
            todo, step = todo[~same & (held != -1)], step + 1
        return out, found


# --- scores --------------------------------------------------------------------------------------


def evidence(diff: np.ndarray, owner: np.ndarray, texts: int, window: int = WINDOW) -> tuple[np.ndarray, np.ndarray]:
    """Of every text the largest mean difference over a passage, and the whole text's mean."""
    diff = diff.astype(np.float64)
    size = np.bincount(owner, minlength=texts)
    total = np.bincount(owner, diff, texts)
    best = np.where(size < window, total / window, -np.inf)
    if len(diff) >= window:
        sums = sum(diff[i: len(diff) - window + 1 + i] for i in range(window)) / window
        inside = owner[: len(sums)] == owner[window - 1:]
        np.maximum.at(best, owner[: len(sums)][inside], sums[inside])
    return best, total / np.maximum(size, 1)


def chunks(texts: list, limit: int = CHUNK):
    """(first, last) of runs of texts of about ``limit`` characters."""
    first, size = 0, 0
    for i, t in enumerate(texts):
        size += len(t)
        if size >= limit:
            yield first, i + 1
            first, size = i + 1, 0
    if first < len(texts):
        yield first, len(texts)


def evidences(docs: DataFrame, model: Model, *keep: str) -> DataFrame:
    """(keep..., x, mean) of every row of ``docs(keep..., text)``: passage evidence and the text's mean."""

    def run(batches):
        if not model.pages == 1:
            release()
        for batch in batches:
            texts = [t if isinstance(t, str) else "" for t in batch["text"]]
            x, mean = np.zeros(len(texts)), np.zeros(len(texts))
            for a, b in chunks(texts):
                key, owner = word_hashes(texts[a:b])
                x[a:b], mean[a:b] = evidence(model(key), owner, b - a)
            out = batch[list(keep)].copy()
            out["x"], out["mean"] = x, mean
            yield out

    rows = docs.select(*keep, "text")
    return rows.mapInPandas(run, ", ".join(f"{c} {t}" for c, t in rows.dtypes if c != "text") + ", x double, mean double")


def fit_curve(rows: DataFrame) -> tuple[float, float, float]:
    """Weights of passage evidence and mean, and the offset, of the logistic curve over
    ``rows(x, mean, label)``, from a histogram of fixed size."""
    at = lambda c: F.least(F.lit(BINS - 1), F.greatest(F.lit(0), ((F.col(c) - LOW) / (HIGH - LOW) * BINS).cast("int")))
    table = rows.groupBy(at("x").alias("x"), at("mean").alias("m"), "label").agg(F.count("*").alias("n"), F.avg("x").alias("ax"), F.avg("mean").alias("am")).orderBy("x", "m", "label").collect()
    y, n = np.array([r["label"] for r in table], float), np.array([r["n"] for r in table], float)
    if len(set(y)) < 2:
        share = float((y * n).sum() / n.sum()) if len(y) else 0.0
        return 0.0, 0.0, float(np.log((share + 1e-9) / (1 - share + 1e-9)))
    design = np.array([[r["ax"], r["am"], 1.0] for r in table]).clip([LOW, LOW, 1], [HIGH, HIGH, 1])
    w, ridge = np.zeros(3), np.diag([0.05, 0.05, 1e-6])
    for _ in range(100):
        p = 1 / (1 + np.exp(-np.clip(design @ w, -40, 40)))
        step = np.linalg.solve((design * (n * p * (1 - p))[:, None]).T @ design + ridge, design.T @ (n * (y - p)) - ridge @ w)
        w = w + np.clip(step, -5, 5)
        if np.abs(step).max() < 1e-9:
            break
    return float(w[0]), float(w[1]), float(w[2])


def score(docs: DataFrame, labels: DataFrame, page: int = PAGE) -> DataFrame:
    """Per row of ``docs(doc_id, text)``: doc_id, held_out, score, predicted, evidence, mean_difference."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    known = labels.where("doc_id IS NOT NULL AND toxic IS NOT NULL").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max("toxic").cast("int").alias("label"))
    part = fold(F.col("doc_id"))
    # labels grow with the documents, so they are never broadcast: the labelled texts are shuffled at any size
    learnt = docs.where(part > 0).join(known.where(part > 0).hint("merge"), "doc_id")
    learnt = materialise(learnt.select("text", "label", (part == FOLDS - 1).alias("last")), "toxic-learnt")
    counts = materialise(count_words(learnt), "toxic-counts")
    early = fit_model(counts, F.col("toxic"), F.col("ordinary"), page)
    a, b, c = fit_curve(evidences(learnt.where("last"), early, "label"))
    model = fit_model(counts, F.col("toxic") + F.col("toxic_last"), F.col("ordinary") + F.col("ordinary_last"), page)
    discard(learnt, counts)
    clipped = lambda v: F.greatest(F.lit(LOW), F.least(F.lit(HIGH), F.col(v)))
    p = F.lit(1.0) / (F.lit(1.0) + F.exp(-(F.lit(a) * clipped("x") + F.lit(b) * clipped("mean") + F.lit(c))))
    found = evidences(docs, model, "doc_id")
    return found.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), p.alias("score"), (p >= 0.5).cast("int").alias("predicted"), F.col("x").alias("evidence"), F.col("mean").alias("mean_difference"))
