"""Benchmark decontamination by pigeonhole pieces and bit-parallel edit distance.

A test item with an error budget of k edits is split into k+1 pieces; a passage within k edits holds at
least one piece unchanged. One automaton over all pieces finds exact piece hits in every whole text,
and each hit's neighbourhood is verified with Myers' bit-parallel distance.

Texts and items are compared in lower case, words apart by one space, ASCII punctuation removed. An item
without an error budget is found only as whole words, and one shorter than ``MIN_PIECE`` characters only as
a whole text: a single "yes" says nothing about a document.

The items are a stated query set: they are sent to all tasks in blocks of a bounded number of
characters, one pass over the documents for each block, so memory does not follow the benchmark.

Defined cases: null or empty texts and items never match; repeated rows match alike; items equal after
normalisation are searched once and reported under each id.
"""

from __future__ import annotations

import uuid
from functools import reduce

import ahocorasick
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import filter_rows, held

ERROR_RATE = 0.05
MIN_PIECE = 12
BLOCK_CHARS = 8_000_000
HIT = "doc_id long, item_id long, distance int, position int"

_KEEP = bytes(b if 48 <= b <= 57 or 97 <= b <= 122 or b >= 128 else 32 for b in range(256))


def normalise(text: str | None) -> str:
    if not isinstance(text, str):
        return ""
    return b" ".join(text.lower().encode("utf-8", "surrogatepass").translate(_KEEP).split()).decode("utf-8", "surrogatepass")


def budget(length: int, rate: float = ERROR_RATE, min_piece: int = MIN_PIECE) -> int:
    """Edits allowed: a share of the length, few enough that no piece is shorter than ``min_piece``."""
    return max(0, min(int(length * rate), length // min_piece - 1))


def pieces(item: str, k: int) -> list[tuple[int, str]]:
    """(offset, piece) of k+1 pieces of nearly equal length."""
    cuts = [i * len(item) // (k + 1) for i in range(k + 2)]
    return [(a, item[a:b]) for a, b in zip(cuts, cuts[1:])]


class Pattern:
    """One item ready for Myers' algorithm; its columns are bits of one integer."""

    def __init__(self, item: str, k: int):
        self.text, self.k = item, k
        self.full, self.top = (1 << len(item)) - 1, 1 << (len(item) - 1)
        self.match: dict[str, int] = {}
        for i, c in enumerate(item):
            self.match[c] = self.match.get(c, 0) | 1 << i

    def best(self, window: str) -> tuple[int, int]:
        """(smallest distance to any part of the window, where that part ends)."""
        grow, shrink, score = self.full, 0, len(self.text)
        least, at = score, 0
        for j, c in enumerate(window):
            same = self.match.get(c, 0)
            diagonal = ((same & grow) + grow ^ grow | same | shrink) & self.full
            up, down = shrink | self.full & ~(diagonal | grow), grow & diagonal
            if up & self.top:
                score += 1
            elif down & self.top:
                score -= 1
            if score < least:
                least, at = score, j + 1
            up, down = up << 1 & self.full, down << 1 & self.full
            grow, shrink = down | self.full & ~((same | shrink) | up), up & (same | shrink)
        return least, at


class Searcher:
    """One automaton over the pieces of all items; lines and items without a budget have a space at either end."""

    def __init__(self, items: list[tuple[int, str]], rate: float = ERROR_RATE, min_piece: int = MIN_PIECE):
        by_text: dict[str, list[int]] = {}
        self.short: dict[str, list[int]] = {}
        for i, t in items:
            if n := normalise(t):
                found = self.short if len(n) < min_piece else by_text
                found.setdefault(n if budget(len(n), rate, min_piece) or len(n) < min_piece else f" {n} ", []).append(i)
        self.patterns = [Pattern(t, 0 if t[0] == " " else budget(len(t), rate, min_piece)) for t in by_text]
        self.ids = list(by_text.values())
        owners: dict[str, list[tuple[int, int]]] = {}
        for p, pattern in enumerate(self.patterns):
            for off, piece in pieces(pattern.text, pattern.k):
                owners.setdefault(piece, []).append((p, off))
        self.automaton = ahocorasick.Automaton()
        for piece, own in owners.items():
            self.automaton.add_word(piece, (len(piece), own))
        if owners:
            self.automaton.make_automaton()

    def search(self, text: str | None) -> list[tuple[int, int, int]]:
        """(item id, distance, where the passage ends in the normalised text), best place per item."""
        line = normalise(text)
        whole = [(i, 0, len(line)) for i in self.short.get(line, ())]
        if not line or not self.patterns:
            return whole
        line = f" {line} "
        found: dict[int, tuple[int, int]] = {}
        tried: set[tuple[int, int]] = set()
        for end, (size, own) in self.automaton.iter(line):
            for p, off in own:
                if found.get(p, (1, 0))[0] == 0:
                    continue
                pattern = self.patterns[p]
                k, start = pattern.k, end + 1 - size - off
                if start >= 0 and line.startswith(pattern.text, start):
                    found[p] = (0, start + len(pattern.text))
                    continue
                if (p, start) in tried:
                    continue
                tried.add((p, start))
                low = max(0, start - k)
                least, at = pattern.best(line[low: start + len(pattern.text) + k])
                if least <= k and (p not in found or (least, low + at) < found[p]):
                    found[p] = (least, low + at)
        ends = {p: min(at - (2 if self.patterns[p].text[0] == " " else 1), len(line) - 2) for p, (_, at) in found.items()}
        return whole + [(i, d, ends[p]) for p, (d, _) in found.items() for i in self.ids[p]]


def item_blocks(items: DataFrame, limit: int = BLOCK_CHARS):
    """The items in blocks of at most ``limit`` characters (a longer item alone), a block at a time."""
    block, size = [], 0
    for r in items.where("item_id IS NOT NULL AND text IS NOT NULL").select("item_id", "text").toLocalIterator():
        if block and size + len(r["text"]) > limit:
            yield block
            block, size = [], 0
        block.append((r["item_id"], r["text"]))
        size += len(r["text"])
    if block:
        yield block


def leaks(docs: DataFrame, items: DataFrame, rate: float = ERROR_RATE, min_piece: int = MIN_PIECE, limit: int = BLOCK_CHARS) -> DataFrame:
    """One row for each document and item it holds within the item's budget."""
    spark = docs.sparkSession
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").where("text IS NOT NULL")

    def over(block):
        sent, name = spark.sparkContext.broadcast(block), uuid.uuid4().hex

        def run(batches):
            searcher = held(("searcher", name), lambda: Searcher(sent.value, rate, min_piece))
            for batch in batches:
                rows = [(d, i, n, at) for d, t in zip(batch["doc_id"], batch["text"], strict=True) for i, n, at in searcher.search(t)]
                yield pd.DataFrame(rows, columns=["doc_id", "item_id", "distance", "position"]).astype({"doc_id": "Int64", "item_id": "int64", "distance": "int32", "position": "int32"})

        return texts.mapInPandas(run, HIT)

    passes = [over(b) for b in item_blocks(items, limit)]
    return reduce(DataFrame.unionByName, passes) if passes else spark.createDataFrame([], HIT)


def clean(docs: DataFrame, items: DataFrame, rate: float = ERROR_RATE, min_piece: int = MIN_PIECE, limit: int = BLOCK_CHARS) -> DataFrame:
    """Rows of ``docs``, all its columns, without a leak; a filter for each block of items, no join."""
    spark = docs.sparkSession

    def without(rows, block):
        sent, name = spark.sparkContext.broadcast(block), uuid.uuid4().hex

        def keep(part):
            searcher = held(("searcher", name), lambda: Searcher(sent.value, rate, min_piece))
            return [not searcher.search(t) for t in part["text"]]

        return filter_rows(rows, ["text"], keep)

    return reduce(without, item_blocks(items, limit), docs)
