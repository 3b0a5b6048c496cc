"""Quality classifier from overlapping heuristic labellers.

Each labeller votes good, bad or abstains on a whole text. Documents with the same votes are one
pattern; expectation-maximisation over pattern counts estimates every labeller's accuracy and the share
of good documents without labels. The pattern's posterior labels a bounded sample, on which a linear
scorer over hashed character trigrams is trained; it scores every document.

The number of patterns is fixed by the labellers (three to their power), so what reaches the driver
does not grow with the documents. The scorer's sample is at most ``SAMPLE`` rows, the ones with the
smallest id hashes.

Defined cases: null and empty texts have no words, get the bad votes of an empty text and score from
the offset alone; repeated rows vote alike; with no rows nothing is fitted and the result is empty.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise

SAMPLE = 6000
BUCKETS = 4096
ROUNDS = 500
#: Frequent function words of the languages covered.
FUNCTION_WORDS = frozenset(
    "the of and to in is it that for was on are with as be at by this a an "
    "der die das und ist von zu mit den für auf ein eine im dem nicht "
    "le la les de des et est un une que qui dans pour en du au "
    "el los las y es por con para una del se lo".split()
)


def votes(text) -> tuple[int, ...]:
    """One vote (1 good, 0 abstain, -1 bad) of each labeller."""
    text = text if isinstance(text, str) else ""
    words = text.split()
    n = len(words)
    if not n:
        return (-1,) * len(LABELLERS)
    facts = {"text": text, "words": words, "n": n, "lower": [w.lower().strip(".,;:!?()\"'") for w in words]}
    return tuple(f(facts) for f in LABELLERS)


def _band(value: float, good: float, bad: float) -> int:
    """Good up to ``good``, bad from ``bad``."""
    return 1 if value <= good else -1 if value >= bad else 0


def few_symbols(d):
    return _band(sum(map(d["text"].count, "#*$%&|<>")) / d["n"], 0.05, 0.3)


def varied_words(d):
    if d["n"] < 10:
        return 0
    return _band(1 - len(set(d["lower"])) / d["n"], 0.6, 0.8)


def sober_case(d):
    letters = any(map(str.isalpha, d["text"]))
    upper = sum(map(str.isupper, d["words"]))
    return _band(upper / d["n"], 0.15, 0.5) if letters else -1


def few_shouts(d):
    return _band(d["text"].count("!") / d["n"], 0.1, 0.4)


def function_words(d):
    if d["n"] < 15:
        return 0
    return _band(-sum(map(FUNCTION_WORDS.__contains__, d["lower"])) / d["n"], -0.06, -0.02)


def sentences(d):
    stops = d["text"].count(".") + d["text"].count("?") + d["text"].count("!")
    return _band(d["n"] / (stops + 1), 40, 120)


def word_lengths(d):
    mean = sum(map(len, d["words"])) / d["n"]
    return 1 if 3 <= mean <= 9 else -1 if mean < 2 or mean > 14 else 0


def enough_words(d):
    return 1 if d["n"] >= 40 else -1 if d["n"] < 8 else 0


LABELLERS = (few_symbols, varied_words, sober_case, few_shouts, function_words, sentences, word_lengths, enough_words)


def pattern_id(v: tuple[int, ...]) -> int:
    out = 0
    for x in v:
        out = 3 * out + x + 1
    return out


def pattern_votes(ids: np.ndarray) -> np.ndarray:
    """(patterns, labellers) votes of pattern numbers."""
    digits, rest = [], np.asarray(ids, np.int64)
    for _ in LABELLERS:
        digits.append(rest % 3 - 1)
        rest = rest // 3
    return np.stack(digits[::-1], axis=1)


#: Belief about any labeller before it is seen: chance that a vote is (bad, good) on bad and on good
#: documents, worth ``PSEUDO`` documents of each class whatever their number.
PRIOR = np.array([[0.4, 0.6], [0.01, 0.99]])
PSEUDO = 5.0


def expectation_maximisation(patterns: np.ndarray, counts: np.ndarray, rounds: int = ROUNDS) -> tuple[float, np.ndarray, np.ndarray]:
    """(share of good, vote probabilities[labeller, class, vote], posterior of good for each pattern).

    Labellers are independent given the class. An abstention says nothing: the probabilities are of votes
    that are cast, so the classes cannot settle on short against long texts, which differ in who abstains.
    The start, a document is good unless a labeller objects, says which class is which.
    """
    cast = np.stack([(patterns == v).astype(float) for v in (-1, 1)], axis=2)
    good = 1 / (1 + np.exp(-(2.0 - 3.0 * (patterns < 0).sum(axis=1))))
    for _ in range(rounds):
        weight = np.stack([counts * (1 - good), counts * good])
        share = (weight[1].sum() + 1) / (counts.sum() + 2)
        tally = np.einsum("cp,plv->lcv", weight, cast) + PSEUDO * PRIOR
        table = tally / tally.sum(axis=2, keepdims=True)
        logp = np.einsum("plv,lcv->pc", cast, np.log(table)) + np.log([1 - share, share])
        new = 1 / (1 + np.exp(np.clip(logp[:, 0] - logp[:, 1], -60, 60)))
        done = np.abs(new - good).max() < 1e-10
        good = new
        if done:
            break
    return float(share), table, good


def accuracies(patterns: np.ndarray, counts: np.ndarray, posterior: np.ndarray) -> np.ndarray:
    """Estimated probability that a labeller is right when it votes (NaN for one that never does)."""
    right = (counts * posterior) @ (patterns > 0) + (counts * (1 - posterior)) @ (patterns < 0)
    return right / np.where((votes := counts @ (patterns != 0)) > 0, votes, np.nan)


def buckets(text) -> np.ndarray:
    """Bucket of every character trigram of the lower-cased text."""
    if not isinstance(text, str) or not text:
        return np.empty(0, np.int64)
    code = np.frombuffer((" " + text.lower() + " ").encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
    key = code[:-2] << np.uint64(42) | code[1:-1] << np.uint64(21) | code[2:]
    return ((key * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - BUCKETS.bit_length() + 1)).astype(np.int64)


def train(features: np.ndarray, target: np.ndarray, rounds: int = 300, rate: float = 0.3, ridge: float = 1e-4) -> tuple[np.ndarray, float]:
    """Logistic regression on frequencies with soft targets, by full-batch Adam."""
    w, b = np.zeros(features.shape[1], np.float32), 0.0
    m, v, mb, vb = np.zeros_like(w), np.zeros_like(w), 0.0, 0.0
    for t in range(1, rounds + 1):
        p = 1 / (1 + np.exp(-np.clip(features @ w + b, -40, 40)))
        err = (p - target).astype(np.float32)
        g, gb = features.T @ err / len(target) + ridge * w, float(err.mean())
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        mb, vb = 0.9 * mb + 0.1 * gb, 0.999 * vb + 0.001 * gb * gb
        w = w - rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
        b -= rate * (mb / (1 - 0.9**t)) / (np.sqrt(vb / (1 - 0.999**t)) + 1e-8)
    return w, float(b)


SCALE = 30.0  # frequencies are small; this puts weights near one


def classify(docs: DataFrame, sample: int = SAMPLE) -> DataFrame:
    """Per row of ``docs(doc_id, text)``: doc_id, votes, posterior, score, good (score >= 0.5)."""
    spark = docs.sparkSession
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")

    def vote(batches):
        for batch in batches:
            yield pd.DataFrame({"doc_id": batch["doc_id"].astype("Int64"), "pattern": np.array([pattern_id(votes(t)) for t in batch["text"]], np.int32)})

    voted = materialise(docs.mapInPandas(vote, "doc_id long, pattern int"), "votes")
    counted = sorted((r["pattern"], r["n"]) for r in voted.groupBy("pattern").agg(F.count("*").alias("n")).collect())  # at most 3^8 rows
    ids, counts = np.array([p for p, _ in counted], np.int64), np.array([n for _, n in counted], float)
    if not len(ids):
        return spark.createDataFrame([], "doc_id long, votes string, posterior double, score double, good boolean")
    share, table, posterior = expectation_maximisation(pattern_votes(ids), counts)
    by_pattern = dict(zip(ids.tolist(), posterior.tolist(), strict=True))

    order = F.xxhash64(F.coalesce(F.col("doc_id"), F.lit(-1)))
    part = min(1.0, 1.2 * sample / counts.sum())
    drawn = docs.where((order.cast("double") / 2.0**64 + 0.5) < part)

    def frequencies(batches):
        for batch in batches:
            rows = []
            for text in batch["text"]:
                k, n = np.unique(buckets(text), return_counts=True)
                rows.append((pattern_id(votes(text)), k.astype(np.uint16).tobytes(), (n / max(1, n.sum())).astype(np.float32).tobytes()))
            yield pd.DataFrame(rows, columns=["pattern", "k", "f"])

    rows = drawn.orderBy(order).limit(sample).mapInPandas(frequencies, "pattern int, k binary, f binary").collect()
    features, target = np.zeros((len(rows), BUCKETS), np.float32), np.zeros(len(rows))
    for i, r in enumerate(rows):
        features[i, np.frombuffer(r["k"], np.uint16)] = SCALE * np.frombuffer(r["f"], np.float32)
        target[i] = by_pattern[r["pattern"]]
    weights, offset = train(features, target) if len(rows) else (np.zeros(BUCKETS, np.float32), 0.0)
    sent = spark.sparkContext.broadcast((weights, offset))

    def run(batches):
        w, b = sent.value
        for batch in batches:
            z = np.array([SCALE * float(w[h].mean()) if len(h) else 0.0 for h in map(buckets, batch["text"])]) + b
            patterns = np.array([pattern_id(votes(t)) for t in batch["text"]], np.int64)
            p = 1 / (1 + np.exp(-np.clip(z, -40, 40)))
            yield pd.DataFrame({
                "doc_id": batch["doc_id"].astype("Int64"), "votes": ["".join("-0+"[x + 1] for x in v) for v in pattern_votes(patterns)],
                "posterior": [by_pattern[x] for x in patterns.tolist()], "score": p, "good": p >= 0.5,
            })

    return docs.mapInPandas(run, "doc_id long, votes string, posterior double, score double, good boolean")
