"""Quality rules with tokeniser fertility.

A public vocabulary measures every whole text: characters per token, share of byte-fallback tokens and
entropy of its tokens. A text outside the band of its language (of its main script where the language
has none) is rejected, as is one that fails the base rules.

Words are runs of anything but space and U+0009-U+000D. Each distinct word is tokenised once for a
worker (the vocabulary never joins words), so a text's tokens are those of its words.

Defined cases: null texts have no words, count zero in everything and fail the base rules; texts
without tokens have null measures.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import filter_rows, held

CACHE_LIMIT = 200_000  # words kept per worker; only speed depends on it
SYMBOLS = b"#*$%&|<>"
SCHEMA = (
    "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean,"
    " n_tokens long, chars_per_token double, byte_share double, token_entropy double, script string"
)


@dataclass(frozen=True)
class Band:
    """Accepted measures. ``entropy`` bounds the token entropy in bits over min(10, log2 of the tokens)."""

    chars_low: float = 1.3
    chars_high: float = 6.5
    byte_share: float = 0.08
    entropy: float = 0.55


#: By language first, else by main script.
BANDS = {
    "en": Band(1.75, 6.5, 0.08, 0.63), "de": Band(1.75, 6.5, 0.08, 0.63), "fr": Band(1.6, 6.5, 0.08, 0.62), "es": Band(1.6, 6.5, 0.08, 0.63),
    "latin": Band(), "cyrillic": Band(1.2, 6.0), "greek": Band(0.8, 5.0, 0.3), "arabic": Band(0.6, 5.0, 0.3),
    "cjk": Band(0.3, 3.0, 0.7), "other": Band(0.2, 8.0, 1.0),
}
SCRIPTS = [(0x0000, "latin"), (0x0370, "greek"), (0x0400, "cyrillic"), (0x0530, "other"), (0x0600, "arabic"), (0x0780, "other"), (0x1E00, "latin"), (0x1F00, "greek"), (0x2000, "other"), (0x2E80, "cjk"), (0xD7B0, "other")]


def main_script(text: str) -> str:
    """Script of most letters, by block; ASCII texts are Latin."""
    if text.isascii():
        return "latin"
    codes = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
    codes = codes[(codes > 0xBF) | ((codes | 32) >= 97) & ((codes | 32) <= 122)]
    if not len(codes):
        return "other"
    starts = np.array([s for s, _ in SCRIPTS], np.uint32)
    share = np.bincount(np.searchsorted(starts, codes, "right") - 1, minlength=len(SCRIPTS))
    total: dict[str, int] = {}
    for (_, name), n in zip(SCRIPTS, share.tolist(), strict=True):
        total[name] = total.get(name, 0) + n
    return max(total, key=lambda k: (total[k], k))


class Fertility:
    """Token ids of words by a sentencepiece vocabulary, kept for words seen before."""

    def __init__(self, path: str):
        import sentencepiece

        self.model = sentencepiece.SentencePieceProcessor(model_file=path)
        self.is_byte = np.array([self.model.is_byte(i) for i in range(self.model.vocab_size())])
        self.clear()

    def clear(self):
        self.at: dict[bytes, int] = {}
        self.flat, self.offsets, self.bytes_in = np.empty(0, np.int32), np.zeros(1, np.int64), np.empty(0, np.int64)

    def index(self, docs: list[list[bytes]]) -> np.ndarray:
        """Position of every word of all documents in the cache."""
        if len(self.at) > CACHE_LIMIT:
            self.clear()
        missing = {w for words in docs for w in words}.difference(self.at)
        if missing:
            new = list(missing)
            got = self.model.encode([w.decode("utf-8", "replace") for w in new], num_threads=1)
            for w in new:
                self.at[w] = len(self.at)
            sizes = np.fromiter(map(len, got), np.int64, len(got))
            flat = np.fromiter((i for ids in got for i in ids), np.int32, int(sizes.sum()))
            self.flat = np.concatenate([self.flat, flat])
            self.offsets = np.concatenate([self.offsets, self.offsets[-1] + np.cumsum(sizes)])
            owner = np.repeat(np.arange(len(sizes)), sizes)
            self.bytes_in = np.concatenate([self.bytes_in, np.bincount(owner, self.is_byte[flat], len(sizes)).astype(np.int64)])
        look = self.at.__getitem__
        return np.fromiter((look(w) for words in docs for w in words), np.int64, sum(map(len, docs)))

    def measure(self, words: np.ndarray) -> tuple[int, int, float]:
        """(tokens, byte-fallback tokens, entropy in bits) of the words at these positions."""
        distinct, times = np.unique(words, return_counts=True)
        size = self.offsets[distinct + 1] - self.offsets[distinct]
        ends = np.cumsum(size)
        if not len(ends) or not ends[-1]:
            return 0, 0, 0.0
        source = np.repeat(self.offsets[distinct] - (ends - size), size) + np.arange(ends[-1])
        counts = np.bincount(self.flat[source], np.repeat(times, size))
        counts = counts[counts > 0]
        n = counts.sum()
        return int(n), int((self.bytes_in[distinct] * times).sum()), float(np.log2(n) - (counts * np.log2(counts)).sum() / n)


def repeated_words(words: np.ndarray, size: int = 3) -> int:
    """Words inside runs of ``size`` words that occur twice or more; ``words`` are equal for equal words."""
    n = len(words) - size + 1
    if n < 2:
        return 0
    local = np.unique(words, return_inverse=True)[1].astype(np.int64)
    key = local[:n]
    for i in range(1, size):  # exact: pairs are renumbered before the next word joins
        key = np.unique(key * (len(words) + 1) + local[i: i + n], return_inverse=True)[1].astype(np.int64)
    twice = np.bincount(key)[key] > 1
    covered = np.zeros(len(words), bool)
    for i in range(size):
        covered[i: i + n] |= twice
    return int(covered.sum())


def duplicate_lines(raw: bytes) -> int:
    seen, n = set(), 0
    for line in raw.split(b"\n"):
        if line.strip():
            if line in seen:
                n += 1
            seen.add(line)
    return n


def measure_batch(batch: pd.DataFrame, vocabulary: str, bands: dict[str, Band]) -> pd.DataFrame:
    fert, rows = held(("fertility", vocabulary), lambda: Fertility(vocabulary)), []
    texts = [t if isinstance(t, str) else "" for t in batch["text"]]
    raws = [t.encode("utf-8", "surrogatepass") for t in texts]
    docs = [r.split() for r in raws]
    index = fert.index(docs)
    at = 0
    for doc_id, lang, text, raw, words in zip(batch["doc_id"], batch["lang"], texts, raws, docs, strict=True):
        own = index[at: at + len(words)]
        at += len(words)
        n = len(words)
        blank = sum(map(raw.count, (b" ", b"\t", b"\n", b"\r", b"\v", b"\f")))
        chars = len(text) - blank
        symbols = sum(raw.count(bytes([s])) for s in SYMBOLS)
        repeat = repeated_words(own)
        failed = n < 50 or 100 * repeat > 50 * n
        tokens, fallback, entropy = fert.measure(own)
        script = main_script(text)
        band = bands.get(lang if isinstance(lang, str) else "", bands[script])
        if tokens:
            per, share = chars / tokens, fallback / tokens
            most = np.log2(min(tokens, len(fert.is_byte))) if tokens > 1 else 1.0
            fits = band.chars_low <= per <= band.chars_high and share <= band.byte_share and entropy >= band.entropy * min(most, 10.0)
        else:
            per = share = None
            fits = False
        rows.append((doc_id, n, chars, symbols, duplicate_lines(raw), repeat, failed, bool(fits and not failed), tokens, per, share, entropy if tokens else None, script))
    return pd.DataFrame(rows, columns=[c.split()[0] for c in SCHEMA.split(",")]).astype({"doc_id": "Int64"})


def rules(docs: DataFrame, vocabulary: str, bands: dict[str, Band] | None = None) -> DataFrame:
    """Measures and verdict of every row of ``docs(doc_id, text, lang)``."""
    bands = BANDS if bands is None else bands

    def run(batches):
        for batch in batches:
            for i in range(0, len(batch), 512):
                yield measure_batch(batch.iloc[i: i + 512], vocabulary, bands)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.col("lang").cast("string").alias("lang")).mapInPandas(run, SCHEMA)


def keep(docs: DataFrame, vocabulary: str, bands: dict[str, Band] | None = None) -> DataFrame:
    """Rows of ``docs``, all its columns, that the rules keep."""
    bands = BANDS if bands is None else bands
    return filter_rows(docs, ["doc_id", "text", "lang"], lambda part: measure_batch(part, vocabulary, bands)["kept"])
