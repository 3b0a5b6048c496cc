"""Substring deduplication with a compressed FM-index per shard.

A window of ``WINDOW`` words that occurs twice anywhere marks all its words as repeated. Windows are
grouped by an anchor: the smallest hash of a run of ``GRAM`` words inside. Equal windows have equal
anchors, so

1. every document is cut into segments, maximal runs of windows with one anchor;
2. segments whose anchor occurs once, inside them and elsewhere, hold no repeated window and go no
   further;
3. equal segments are one: each distinct segment is sent once, with its number of occurrences;
4. distinct segments are dealt to shards by anchor. A shard indexes its segments (words as numbers, a
   suffix array to the window's depth, Burrows-Wheeler transform, wavelet tree with rank directories)
   and streams them through backward search. After each step the suffix interval is widened back to the
   window's depth, so every position yields its matching statistic cut at the window: how many windows
   equal the one that starts there. Intervals of positions with two or more are reported;
5. documents collect the reports of their segments, and drop the covered words; those without any are not
   shuffled, nor are texts when no words of theirs are sent to a shard.

An anchor with more than ``HOT`` distinct segments (a passage shared by very many documents) is not
kept together: its segments are cut again, into runs of windows that agree on ``FINER`` further anchors as
well, and what is still too many for one anchor into single windows. Equal pieces are added up before they
are dealt, and what a shard reports of a piece goes back to the segments that hold it by ``join_hubs``: a
report is sent once, or broadcast if very many segments hold its piece, so no task gets a row for each
segment of a passage and no report is copied.

Words are told apart by ``word_keys``; segments and single windows by 128-bit BLAKE2 digests of their
words' keys. Anchors are plain hashes: a collision there costs time, not results.

Defined cases: null and empty texts have no words and the hash of the empty string; texts shorter than
a window keep all words; rows that repeat count as occurrences of one another. Rows are told apart by
(doc_id, hash of the text); equal rows get equal results.
"""

from __future__ import annotations

import hashlib
from hashlib import blake2b

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, join_hubs, materialise, mixed, numbered, release, shuffle_partitions, told_apart, word_keys

WINDOW = 35
GRAM = 6
HOT = 1000
FINER = 3
SHARD_WORDS = 250_000
CLEAN = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"

_MIX = np.uint64(0x9E3779B97F4A7C15)


def words_of(text) -> list[bytes]:
    """Runs of anything but space and U+0009-U+000D."""
    return text.encode("utf-8", "surrogatepass").split() if isinstance(text, str) else []


# --- segments ------------------------------------------------------------------------------------

def sliding_min(values: np.ndarray, width: int) -> np.ndarray:
    """Minimum of every run of ``width`` values: two running minima over blocks."""
    n = len(values) - width + 1
    pad = -len(values) % width
    blocks = np.concatenate([values, np.full(pad, np.iinfo(values.dtype).max, values.dtype)]).reshape(-1, width)
    ahead = np.minimum.accumulate(blocks, axis=1).reshape(-1)
    behind = np.minimum.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].reshape(-1)
    return np.minimum(behind[:n], ahead[width - 1: width - 1 + n])


def word_spans(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(bytes of all texts, places where each word starts and ends, its text's number)."""
    buffer = np.frombuffer(b"\xff".join(texts) + b"\xff", np.uint8)  # a byte that UTF-8 has not
    blank = (buffer == 32) | (buffer == 255) | ((buffer >= 9) & (buffer <= 13))
    edge = np.diff(np.concatenate([[True], blank]).astype(np.int8))
    start, end = np.flatnonzero(edge == -1), np.flatnonzero(edge == 1)
    return buffer, start, end, np.searchsorted(np.flatnonzero(buffer == 255), start)


def digests(rows: np.ndarray, first: np.ndarray, stop: np.ndarray) -> np.ndarray:
    """(runs, 2) signed 64-bit halves of the digests of rows[first:stop]."""
    joined = b"".join([blake2b(rows[a:b], digest_size=16).digest() for a, b in zip(first.tolist(), stop.tolist(), strict=True)])
    return np.frombuffer(joined, "<i8").reshape(-1, 2)


class Runs:
    """Runs of windows of ``texts`` that agree on all of ``anchors`` (numbers of hashes; none: each window
    alone), computed over arrays: text number, first word, windows, what to deal by, digests of the words."""

    def __init__(self, texts: list[bytes], window: int, gram: int, anchors: tuple[int, ...]):
        self.buffer, self.start, self.end, owner = word_spans(texts)
        self.owner, self.first, self.n = (np.empty(0, np.int64),) * 3
        self.deal, self.twice, self.digest = np.empty(0, np.int64), np.empty(0, bool), np.empty((0, 2), np.int64)
        if len(self.start) < window:
            return
        keys = word_keys(self.buffer, self.start, self.end)
        h = mixed(*keys)
        run = h[: len(h) - gram + 1].copy()
        for i in range(1, gram):
            run = (run ^ (run >> np.uint64(29))) * _MIX + h[i: i + len(run)]
        run = (run ^ (run >> np.uint64(32))) * _MIX
        hashes = [run if a == 0 else mixed(run, np.full(len(run), a)) for a in anchors]
        lows = [sliding_min(x, window - gram + 1) for x in hashes]
        inside = owner[: len(h) - window + 1] == owner[window - 1:]  # windows of one text
        fresh = np.full(len(inside), not anchors)
        fresh[0] = True
        fresh[1:] |= (owner[1: len(inside)] != owner[: len(inside) - 1]) | ~inside[:-1]
        for low in lows:
            fresh[1:] |= low[1:] != low[:-1]
        fresh &= inside
        first = np.flatnonzero(fresh)
        if not len(first):
            return
        n = np.bincount(np.cumsum(fresh)[inside] - 1, minlength=len(first))
        rows = np.stack([k.view(np.int64) for k in keys], 1)
        base = np.searchsorted(owner, np.arange(len(texts)))
        self.owner, self.at, self.first, self.n = owner[first], first, first - base[owner[first]], n
        self.digest = digests(rows, first, first + n + window - 1)
        self.deal = lows[0][first].view(np.int64) if len(lows) == 1 else mixed(*[x[first] for x in lows]).view(np.int64) if lows else self.digest[:, 0]
        if len(lows) == 1:  # does the anchor occur twice inside?
            size = n + window - gram
            offset = np.cumsum(size) - size
            place = np.repeat(first - offset, size) + np.arange(int(size.sum()))
            self.twice = np.add.reduceat(hashes[0][place] == np.repeat(lows[0][first], size), offset) > 1

    def words(self, i: int, window: int) -> bytes:
        """The words of a run of texts whose words stand one space apart."""
        return self.buffer[self.start[self.at[i]]: self.end[self.at[i] + self.n[i] + window - 2]].tobytes()


def find_segments(docs: DataFrame, window: int = WINDOW, gram: int = GRAM) -> DataFrame:
    """Rows (doc_id, text_hash, start, n, anchor, twice, seg_a, seg_b) of all segments; the last two are its digest."""

    def run(batches):
        release()
        for batch in batches:
            for at in range(0, len(batch), 500):
                part = batch.iloc[at: at + 500]
                r = Runs([t.encode("utf-8", "surrogatepass") if isinstance(t, str) else b"" for t in part["text"]], window, gram, (0,))
                yield pd.DataFrame({
                    "doc_id": part["doc_id"].astype("Int64").array[r.owner], "text_hash": part["text_hash"].to_numpy()[r.owner], "start": r.first.astype(np.int32),
                    "n": r.n.astype(np.int32), "anchor": r.deal, "twice": r.twice, "seg_a": r.digest[:, 0], "seg_b": r.digest[:, 1],
                })

    return docs.mapInPandas(run, "doc_id long, text_hash long, start int, n int, anchor long, twice boolean, seg_a long, seg_b long")


# --- FM-index ------------------------------------------------------------------------------------


class WaveletTree:
    """Levelwise wavelet tree (matrix layout) over digits of two bits.

    A level's rank directory is whole: for every digit and position, where the digits before it end up in the
    next level. A rank is one look-up a level.
    """

    def __init__(self, symbols: np.ndarray, size: int):
        self.n, self.levels = len(symbols), []
        rest = symbols.astype(np.int32)
        for shift in range(2 * ((max(1, int(size - 1).bit_length()) - 1) // 2), -1, -2):
            digit = (rest >> shift & 3).astype(np.uint8)
            goes, start = np.zeros((4, self.n + 1), np.int32), 0
            for d in range(4):
                np.cumsum(digit == d, out=goes[d, 1:])
                goes[d] += start
                start = int(goes[d, -1])
            self.levels.append((shift, goes.reshape(-1)))
            rest = np.concatenate([rest[digit == d] for d in range(4)])

    def ranks(self, symbol: np.ndarray, at: np.ndarray) -> np.ndarray:
        """Occurrences of each symbol before positions, up to a constant that all positions of a symbol share."""
        for shift, goes in self.levels:
            at = goes[at + (symbol >> shift & 3) * (self.n + 1)]
        return at


class FMIndex:
    """Index over segments of symbols >= 1; every segment is closed by the symbol 0.

    Suffixes are ordered to ``window`` symbols only. For every
    place there is where suffixes with its prefix start, and where those before it end: all that widening an interval
    back to the window's depth needs.
    """

    def __init__(self, symbols: np.ndarray, window: int, size: int):
        n = len(symbols)
        rank, depth = symbols.astype(np.int64), 1
        while depth < window:  # doubling; a step past the window is cut to it
            step = min(depth, window - depth)
            key = rank * (int(rank.max()) + 1) + np.concatenate([rank[step:], np.zeros(min(step, n), np.int64)])[:n]
            rank = np.unique(key, return_inverse=True)[1]
            depth += step
        self.order = np.argsort(rank, kind="stable")
        change = np.concatenate([[True], np.diff(rank[self.order]) != 0, [True]])
        places, group = np.flatnonzero(change), np.cumsum(change)
        self.starts, self.stops = places[group - 1], places[group - change]
        self.tree = WaveletTree(symbols[self.order - 1], size)  # the text is circular
        first = np.cumsum(np.bincount(symbols, minlength=size)) - np.bincount(symbols, minlength=size)
        self.shift = first - self.tree.ranks(np.arange(size), np.zeros(size, np.int64))
        self.n = n

    def extend(self, symbol, ends):
        """Backward step: the interval of symbol + prefix; ``ends`` holds the lower ends and the upper ones."""
        return self.tree.ranks(symbol, ends) + self.shift[symbol]

    def widen(self, ends):
        """The interval of all suffixes that share the window with those between ``ends``."""
        return np.stack([self.starts[ends[0]], self.stops[ends[1]]])


def repeated(texts: list[np.ndarray], times: np.ndarray, size: int, window: int = WINDOW) -> list[np.ndarray]:
    """Positions of each distinct segment whose window occurs twice or more, by backward search.

    All segments are streamed together from their last word to the first, longest first, so those
    that still have words are a prefix. Each interval's count adds up occurrences of segments.
    """
    lengths = np.array([len(t) for t in texts], np.int64)
    by_length = np.argsort(-lengths, kind="stable")
    symbols = np.zeros(int(lengths.sum() + len(texts)), np.int64)
    ends = np.cumsum(lengths + 1) - 1
    for t, e in zip(texts, ends.tolist(), strict=True):
        symbols[e - len(t): e] = t
    index = FMIndex(symbols, window, size)
    owner = np.searchsorted(ends, index.order)
    held = np.concatenate([[0], np.cumsum(times[owner])])
    reach = np.stack([np.zeros(len(texts), np.int64), np.full(len(texts), index.n, np.int64)])
    hits: list[tuple[np.ndarray, np.ndarray]] = []
    sorted_lengths = lengths[by_length]
    for back in range(1, int(lengths.max()) + 1):
        live = int(np.searchsorted(-sorted_lengths, -back, "right"))
        own = by_length[:live]
        reach = index.extend(symbols[ends[own] - back], reach[:, :live])
        if back >= window:
            if back > window:
                reach = index.widen(reach)
            twice = np.flatnonzero(held[reach[1]] - held[reach[0]] >= 2)
            hits.append((own[twice], lengths[own[twice]] - back))
    segment, at = (np.concatenate(x) for x in zip(*hits)) if hits else (np.empty(0, np.int64),) * 2
    order = np.lexsort((at, segment))
    segment, at = segment[order], at[order]
    cut = np.searchsorted(segment, np.arange(len(texts) + 1))
    return [at[a:b] for a, b in zip(cut, cut[1:])]


def intervals(at: np.ndarray) -> list[int]:
    """Sorted positions to flat pairs (first, last)."""
    if not len(at):
        return []
    cut = np.flatnonzero(np.diff(at) > 1)
    return np.stack([at[np.concatenate([[0], cut + 1])], at[np.concatenate([cut, [len(at) - 1]])]], 1).reshape(-1).tolist()


# --- distributed ---------------------------------------------------------------------------------


PIECE = "deal long, seg_a long, seg_b long, words binary, times long"
SEGMENT = ["seg_a", "seg_b"]


def search_shards(pieces: DataFrame, window: int = WINDOW) -> DataFrame:
    """(seg_a, seg_b, found, n, cut) over ``pieces(shard, seg_a, seg_b, words, times, n, cut)``: repeated windows by shard."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        buffer, start, end, owner = word_spans([bytes(w) for w in pdf["words"]])
        number = numbered(*word_keys(buffer, start, end))[0] + 1
        texts = np.split(number, np.cumsum(np.bincount(owner, minlength=len(pdf)))[:-1])
        found = repeated(texts, pdf["times"].to_numpy(np.int64), int(number.max()) + 1, window)
        keep = [i for i, at in enumerate(found) if len(at)]
        same = {c: pdf[c].to_numpy()[keep] for c in (*SEGMENT, "n", "cut")}
        return pd.DataFrame({**same, "found": [intervals(found[i]) for i in keep]})

    return pieces.groupBy("shard").applyInPandas(run, "seg_a long, seg_b long, n long, cut int, found array<int>")


def cut_out(docs: DataFrame, wanted: DataFrame, window: int = WINDOW) -> DataFrame:
    """The words of wanted segments (doc_id, text_hash, start, n, ...), each from one document. They are cut from none: n is 0."""
    lists = wanted.groupBy("doc_id", "text_hash").agg(F.collect_list(F.struct("start", "n", *SEGMENT, "anchor", "times")).alias("wanted"))
    a, b = told_apart(docs, "text_hash", wanted)[0].alias("a"), lists.alias("b")
    joined = a.join(b, F.col("a.doc_id").eqNullSafe(F.col("b.doc_id")) & (F.col("a.text_hash") == F.col("b.text_hash"))).select("a.text", "b.wanted")

    def run(batches):
        for batch in batches:
            rows = []
            for text, asked in zip(batch["text"], batch["wanted"], strict=True):
                words = words_of(text)
                rows += [(w["anchor"], w["seg_a"], w["seg_b"], b" ".join(words[int(w["start"]): int(w["start"]) + int(w["n"]) + window - 1]), w["times"]) for w in asked]
            yield pd.DataFrame(rows, columns=["deal", "seg_a", "seg_b", "words", "times"])

    return joined.mapInPandas(run, PIECE).withColumn("n", F.lit(0).cast("long"))


def cut_again(pieces: DataFrame, window: int, gram: int, anchors: tuple[int, ...]) -> DataFrame:
    """(deal, seg_a, seg_b, words, times, in_a, in_b, in_n, shift): finer pieces of ``pieces`` and where they stand
    in those. In a batch, words come with the first of equal pieces only."""

    def run(batches):
        for batch in batches:
            for at in range(0, len(batch), 2000):
                part = batch.iloc[at: at + 2000]
                r = Runs([bytes(w) for w in part["words"]], window, gram, anchors)
                met, words = set(), []
                for i, name in enumerate(map(tuple, r.digest.tolist())):
                    words.append(None if name in met else r.words(i, window))
                    met.add(name)
                held = {k: part[k].to_numpy()[r.owner] for k in ("seg_a", "seg_b", "times", "n")}
                yield pd.DataFrame({
                    "deal": r.deal, "seg_a": r.digest[:, 0], "seg_b": r.digest[:, 1], "words": pd.Series(words, dtype=object), "times": held["times"],
                    "in_a": held["seg_a"], "in_b": held["seg_b"], "in_n": held["n"], "shift": r.first.astype(np.int32),
                })

    return pieces.mapInPandas(run, PIECE + ", in_a long, in_b long, in_n long, shift int")


def step(df: DataFrame, label: str) -> DataFrame:
    """``materialise``; what was shuffled for it is deleted when it ends, not when the driver collects its garbage."""
    conf = df.sparkSession.conf
    before = conf.get(CLEAN, None)
    conf.set(CLEAN, "true")
    try:
        return materialise(df, label)
    finally:
        conf.unset(CLEAN) if before is None else conf.set(CLEAN, before)


def split_hot(pieces: DataFrame, key: str, hot: int) -> tuple[DataFrame, DataFrame]:
    """(pieces of keys with at most ``hot`` of them, the others). Such keys are fewer than a piece in ``hot``, so they
    are broadcast and pieces stay where they are."""
    pieces = step(pieces, "pieces")
    many = pieces.groupBy(key).agg(F.count("*").alias("kinds")).where(F.col("kinds") > hot).select(key, F.lit(True).alias("hot"))
    many = step(many, "hot-keys")  # else they are counted again by all that reads the pieces
    told = pieces.join(F.broadcast(many), key, "left").select(*pieces.columns, "hot")
    return told.where("hot IS NULL").drop("hot"), told.where("hot").drop("hot")


def added_up(finer: DataFrame) -> DataFrame:
    """Distinct pieces of ``finer``, with the number of its rows that each stands for."""
    return finer.groupBy("deal", *SEGMENT).agg(F.max("words").alias("words"), F.sum("times").alias("times"), F.count("*").alias("n"))


def found_in(finer: DataFrame, reports: DataFrame) -> DataFrame:
    """Reports on ``finer``, a written table of pieces, as reports on the pieces that hold them.

    A piece that no report is on stands in one other only, else its windows would be repeated; so reports' n has all hubs.
    """
    name = F.struct(*SEGMENT).alias("segment")
    back = join_hubs(finer.select(name, "in_a", "in_b", "in_n", "shift"), reports.select(name, "found", "n"), "segment", finer.count())
    moved = back.select(F.col("in_a").alias("seg_a"), F.col("in_b").alias("seg_b"), F.col("in_n").alias("n"), F.transform("found", lambda x: x + F.col("shift")).alias("found"))
    return moved.groupBy(*SEGMENT).agg(F.flatten(F.collect_list("found")).alias("found"), F.max("n").alias("n"))


def remove_repeats(docs: DataFrame, window: int = WINDOW, gram: int = GRAM, hot: int = HOT, keep_text: bool = False) -> DataFrame:
    """Per row of ``docs(doc_id, text)``: doc_id, n_words, n_removed, kept_sha256 (and the kept text)."""
    spark = docs.sparkSession
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.xxhash64("text").alias("text_hash"))
    found = step(find_segments(docs, window, gram), "segments")
    anchors = found.groupBy("anchor").agg(F.sum(F.when(F.col("twice"), 2).otherwise(1)).alias("seen")).where("seen > 1").select("anchor")
    anchors = step(anchors, "anchors")
    shared = step(told_apart(found.drop("twice"), "anchor", anchors)[0].join(anchors, "anchor"), "shared-segments")
    discard(found, anchors)
    one = F.min(F.struct("text_hash", "doc_id", "start", "n")).alias("at")
    distinct = shared.groupBy(*SEGMENT, "anchor").agg(one, F.count("*").alias("times")).select("at.*", *SEGMENT, "anchor", "times")
    few, many = split_hot(distinct, "anchor", hot)
    runs = step(cut_again(cut_out(docs, many, window), window, gram, tuple(range(FINER + 1))), "hot-runs")
    fewer, more = split_hot(added_up(runs), "deal", hot)
    single = step(cut_again(more, window, gram, ()), "hot-windows")
    last = step(added_up(single), "hot-distinct")
    total = (few.agg(F.sum(F.col("n") + window - 1).alias("w")).first()["w"] or 0) + last.count() * window
    shards = max(shuffle_partitions(spark), int(total // SHARD_WORDS) + 1)
    pieces = [p.withColumn("cut", F.lit(i)) for i, p in enumerate((cut_out(docs, few, window), fewer, last))]
    pieces = pieces[0].unionByName(pieces[1]).unionByName(pieces[2])
    pieces = pieces.withColumn("shard", F.pmod(F.xxhash64("deal"), F.lit(shards)).cast("int"))
    reports = step(search_shards(pieces.drop("deal"), window), "repeats")
    whole, of_runs, of_windows = (reports.where(F.col("cut") == i).drop("cut") for i in range(3))
    coarser = step(found_in(single, of_windows), "repeats-runs")
    coarsest = found_in(runs, of_runs.unionByName(coarser))
    marks = shared.join(whole.unionByName(coarsest), SEGMENT).select("doc_id", "text_hash", "start", "found")
    marks = step(marks.groupBy("doc_id", "text_hash").agg(F.collect_list(F.struct("start", "found")).alias("marks")), "marks")
    discard(last, single, coarser, reports, runs, shared)
    marked, others = told_apart(docs, "text_hash", marks)
    a, b = marked.alias("a"), marks.alias("b")
    both = a.join(b, F.col("a.doc_id").eqNullSafe(F.col("b.doc_id")) & (F.col("a.text_hash") == F.col("b.text_hash")), "left").select("a.doc_id", "a.text", "b.marks")
    both = both.unionByName(others.select("doc_id", "text", F.lit(None).cast(marks.schema["marks"].dataType).alias("marks")))
    schema = "doc_id long, n_words long, n_removed long, kept_sha256 string" + (", kept string" if keep_text else "")

    def run(batches):
        for batch in batches:
            rows = []
            for doc_id, text, marks_ in zip(batch["doc_id"], batch["text"], batch["marks"], strict=True):
                words = words_of(text)
                total = len(words)
                if marks_ is not None:
                    edge = np.zeros(total + 1, np.int64)
                    for m in marks_:
                        pairs = np.asarray(m["found"], np.int64).reshape(-1, 2) + int(m["start"])
                        np.add.at(edge, pairs[:, 0], 1)
                        np.add.at(edge, pairs[:, 1] + window, -1)
                    gone = np.cumsum(edge[:-1]) > 0
                    words = [w for w, g in zip(words, gone.tolist(), strict=True) if not g]
                kept = b" ".join(words)
                rows.append((doc_id, total, total - len(words), hashlib.sha256(kept).hexdigest(), *([kept.decode("utf-8", "surrogatepass")] if keep_text else [])))
            yield pd.DataFrame(rows, columns=[c.split()[0] for c in schema.split(", ")]).astype({"doc_id": "Int64"})

    return both.mapInPandas(run, schema)
