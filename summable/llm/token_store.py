"""Token ids in patched frame-of-reference blocks.

A shard file holds the ids of a run of documents in ascending ``doc_id`` order. Blocks of 128 ids are
stored as offsets from the block's minimum, packed at the width that holds nine tenths of them; the
high bits of the others go to exception lists. A directory with every block's start, minimum and width
ends the file, so any document can be decoded alone.

Layout (little endian)::

    magic "PFORIDS1"
    groups of at most 8192 blocks: packed 32-bit words | exception positions (u8) | exception high bits (u32)
    footer, zlib: block directory, group directory, document directory
    u64 footer offset | u64 number of ids | magic

Defined cases: a null text counts as empty; every document, empty ones too, ends with ``end_id``;
rows with a null ``doc_id`` come first; repeated ids keep all their rows, in order of their text.
"""

from __future__ import annotations

import io
import os
import re
import struct
import zlib

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from .common import bind, filesystem, held, mixed, numbered, shared_dir, shuffle_partitions, trim, word_keys

MAGIC = b"PFORIDS1"
BLOCK = 128
GROUP_BLOCKS = 8192
PERCENTILE = 0.9
MANIFEST = "shard int, path string, n_ids long, n_docs long, n_blocks long, n_exceptions long, n_bytes long"
CACHE_LIMIT = 600_000  # words kept per worker; only speed depends on it
SPACE_MEETS_SPACE = re.compile(r" \s|\s ")


# --- block codec ---------------------------------------------------------------------------------


def bit_lengths(values: np.ndarray) -> np.ndarray:
    return np.ceil(np.log2(values.astype(np.float64) + 1)).astype(np.uint8)


def pack_rows(rows: np.ndarray, width: int) -> np.ndarray:
    """(m, 128) values below 2**width to (m, 4 * width) words."""
    lanes = rows.reshape(len(rows), 4, 32)
    out = np.zeros((len(rows), 4, width), np.uint32)
    for i in range(32):
        word, shift = divmod(i * width, 32)
        out[:, :, word] |= lanes[:, :, i] << np.uint32(shift)
        if shift + width > 32:
            out[:, :, word + 1] |= lanes[:, :, i] >> np.uint32(32 - shift)
    return out.reshape(len(rows), 4 * width)


def unpack_rows(words: np.ndarray, width: int) -> np.ndarray:
    lanes = words.reshape(len(words), 4, width)
    out = np.empty((len(words), 4, 32), np.uint32)
    mask = np.uint32((1 << width) - 1)
    for i in range(32):
        word, shift = divmod(i * width, 32)
        got = lanes[:, :, word] >> np.uint32(shift)
        if shift + width > 32:
            got = got | lanes[:, :, word + 1] << np.uint32(32 - shift)
        out[:, :, i] = got & mask
    return out.reshape(len(words), BLOCK)


def encode_group(ids: np.ndarray) -> tuple[bytes, dict[str, np.ndarray]]:
    """Ids (a whole number of blocks) to bytes and the blocks' directory."""
    rows = ids.reshape(-1, BLOCK)
    base = rows.min(axis=1)
    offsets = rows - base[:, None]
    at = int(np.ceil(PERCENTILE * BLOCK)) - 1
    width = bit_lengths(np.partition(offsets, at, axis=1)[:, at])
    high = offsets >> np.minimum(width, 31)[:, None].astype(np.uint32)
    high[width == 32] = 0
    block, position = np.nonzero(high)
    start = np.concatenate([[0], np.cumsum(4 * width.astype(np.int64))])
    words = np.zeros(start[-1], np.uint32)
    for w in np.unique(width):
        if w:
            own = np.flatnonzero(width == w)
            low = offsets[own] & np.uint32((1 << int(w)) - 1)
            words[start[own][:, None] + np.arange(4 * int(w))] = pack_rows(low, int(w))
    exceptions = np.bincount(block, minlength=len(rows)).astype(np.uint8)
    data = words.tobytes() + position.astype(np.uint8).tobytes() + high[block, position].astype(np.uint32).tobytes()
    return data, {"base": base, "width": width, "exceptions": exceptions}


def decode_group(data: bytes, base: np.ndarray, width: np.ndarray, exceptions: np.ndarray) -> np.ndarray:
    start = np.concatenate([[0], np.cumsum(4 * width.astype(np.int64))])
    n_exc = int(exceptions.sum())
    words = np.frombuffer(data, np.uint32, start[-1])
    position = np.frombuffer(data, np.uint8, n_exc, 4 * start[-1])
    high = np.frombuffer(data[4 * start[-1] + n_exc:], np.uint32, n_exc)
    rows = np.zeros((len(base), BLOCK), np.uint32)
    for w in np.unique(width):
        if w:
            own = np.flatnonzero(width == w)
            rows[own] = unpack_rows(words[start[own][:, None] + np.arange(4 * int(w))], int(w))
    block = np.repeat(np.arange(len(base)), exceptions)
    rows[block, position] |= high << width[block].astype(np.uint32)
    return (rows + base[:, None]).reshape(-1)


class ShardWriter:
    """Streams ids to a shard; holds one group of blocks and the directories."""

    def __init__(self, out):
        self.out, self.at = out, out.write(MAGIC) and len(MAGIC)
        self.pending, self.n_pending, self.n_ids = [], 0, 0
        self.blocks = {"base": [], "width": [], "exceptions": []}
        self.groups, self.docs, self.lengths = [], [], []

    def add(self, doc_ids: list, lengths: np.ndarray, ids: np.ndarray) -> None:
        self.docs.extend(doc_ids)
        self.lengths.append(lengths)
        self.pending.append(ids)
        self.n_pending += len(ids)
        self.n_ids += len(ids)
        step = GROUP_BLOCKS * BLOCK
        if self.n_pending >= step:
            rest = np.concatenate(self.pending)
            for i in range(0, len(rest) - step + 1, step):
                self._group(rest[i: i + step])
            self.pending = [rest[len(rest) // step * step:]]
            self.n_pending = len(self.pending[0])

    def _group(self, ids: np.ndarray) -> None:
        data, directory = encode_group(ids)
        self.groups.append((self.at, len(data), len(ids) // BLOCK))
        self.at += self.out.write(data) and len(data)
        for k, v in directory.items():
            self.blocks[k].append(v)

    def close(self) -> dict:
        if self.n_pending:
            rest = np.concatenate(self.pending)
            self._group(np.concatenate([rest, np.repeat(rest[-1:], -len(rest) % BLOCK)]))
        join = lambda xs, kind: np.concatenate([np.empty(0, kind), *xs]).astype(kind)
        base, width, exceptions = join(self.blocks["base"], np.uint32), join(self.blocks["width"], np.uint8), join(self.blocks["exceptions"], np.uint8)
        present = np.array([d is not None for d in self.docs], np.uint8)
        ids = np.array([0 if d is None else d for d in self.docs], np.int64)
        groups = np.array(self.groups, np.int64).reshape(-1, 3)
        footer = zlib.compress(
            struct.pack("<QQQ", len(base), len(groups), len(ids))
            + base.tobytes() + width.tobytes() + exceptions.tobytes() + groups.tobytes()
            + ids.tobytes() + present.tobytes() + join(self.lengths, np.int64).tobytes(), 1,
        )
        self.out.write(footer + struct.pack("<QQ", self.at, self.n_ids) + MAGIC)
        return {"n_ids": self.n_ids, "n_docs": len(ids), "n_blocks": len(base), "n_exceptions": int(exceptions.sum()), "n_bytes": self.at + len(footer) + 24}


class ShardReader:
    """Directory of a shard and decoding by group or by document."""

    def __init__(self, file):
        self.file = file
        size = file.size()
        file.seek(size - 24)
        at, self.n_ids, magic = struct.unpack("<QQ8s", file.read(24))
        if magic != MAGIC:
            raise ValueError("not a shard of token ids")
        file.seek(at)
        raw = zlib.decompress(file.read(size - 24 - at))
        n_blocks, n_groups, n_docs = struct.unpack_from("<QQQ", raw)
        source = io.BytesIO(raw)
        source.seek(24)
        take = lambda kind, n: np.frombuffer(source.read(np.dtype(kind).itemsize * n), kind)
        self.base, self.width, self.exceptions = take(np.uint32, n_blocks), take(np.uint8, n_blocks), take(np.uint8, n_blocks)
        self.groups = take(np.int64, 3 * n_groups).reshape(-1, 3)
        self.docs, self.present, self.lengths = take(np.int64, n_docs), take(np.uint8, n_docs), take(np.int64, n_docs)
        self.starts = np.concatenate([[0], np.cumsum(self.lengths)])
        self.first_block = np.concatenate([[0], np.cumsum(self.groups[:, 2])])

    def group(self, g: int) -> np.ndarray:
        at, size, _ = self.groups[g]
        self.file.seek(int(at))
        own = slice(self.first_block[g], self.first_block[g + 1])
        return decode_group(self.file.read(int(size)), self.base[own], self.width[own], self.exceptions[own])

    def documents(self):
        """(index, ids) of every document, holding one group and the document at hand."""
        buffer, begin, g = np.empty(0, np.uint32), 0, 0
        for i in range(len(self.docs)):
            lo, hi = int(self.starts[i]), int(self.starts[i + 1])
            if hi > begin + len(buffer):
                parts, have = [buffer[lo - begin:]], begin + len(buffer)
                while have < hi:
                    parts.append(self.group(g))
                    have += len(parts[-1])
                    g += 1
                buffer, begin = np.concatenate(parts), lo
            yield i, buffer[lo - begin: hi - begin]

    def document(self, i: int) -> np.ndarray:
        """One document's ids through the block directory."""
        lo, hi = int(self.starts[i]), int(self.starts[i + 1])
        first = int(np.searchsorted(self.first_block, lo // BLOCK, "right")) - 1
        last = int(np.searchsorted(self.first_block, (hi - 1) // BLOCK, "right")) - 1
        ids = np.concatenate([self.group(g) for g in range(first, last + 1)])
        off = int(self.first_block[first]) * BLOCK
        return ids[lo - off: hi - off]


# --- tokenising ----------------------------------------------------------------------------------


class WordTable:
    """Numbers of words by their keys: open addressing over arrays, looked up a batch at a time."""

    def __init__(self, limit: int):
        self.bits = max(10, int(1.6 * limit).bit_length())
        size = 1 << self.bits
        self.keys = np.zeros(size, np.uint64), np.zeros(size, np.uint64), np.zeros(size, np.uint32)
        self.value = np.full(size, -1, np.int32)

    def _home(self, key: tuple) -> np.ndarray:
        return (mixed(*key) >> np.uint64(64 - self.bits)).astype(np.int64)

    def find(self, key: tuple) -> np.ndarray:
        """The words' numbers, -1 where they are new."""
        home = self._home(key)
        out, todo, step = np.full(len(home), -1, np.int32), np.arange(len(home)), 0
        while len(todo):
            slot = (home[todo] + step) & ((1 << self.bits) - 1)
            value = self.value[slot]
            hit = value >= 0
            for held, asked in zip(self.keys, key, strict=True):
                hit &= held[slot] == asked[todo]
            out[todo[hit]] = value[hit]
            todo, step = todo[~hit & (value >= 0)], step + 1
        return out

    def insert(self, key: tuple, value: np.ndarray) -> None:
        """New, distinct words."""
        home, todo, step = self._home(key), np.arange(len(value)), 0
        while len(todo):
            slot = (home[todo] + step) & ((1 << self.bits) - 1)
            free = np.flatnonzero(self.value[slot] < 0)
            _, own = np.unique(slot[free], return_index=True)
            own = free[own]
            for held, given in zip(self.keys, key, strict=True):
                held[slot[own]] = given[todo[own]]
            self.value[slot[own]] = value[todo[own]]
            todo, step = np.delete(todo, own), step + 1

    def grown(self, limit: int) -> WordTable:
        out, own = WordTable(limit), np.flatnonzero(self.value >= 0)
        out.insert(tuple(k[own] for k in self.keys), self.value[own])
        return out


class WordEncoder:
    """Whole-text ids from the tokenizers library, with repeated words encoded once.

    The vocabulary's own splitter never joins characters across a single space that has a non-space
    neighbour on either side, so a text is the concatenation of its space-led words. Texts in which a
    space meets other white space, or an end of the text, are handed to the library whole, and so are
    texts that hold one of the vocabulary's added tokens.

    Words are told apart by ``word_keys``, looked up over arrays; only words that are new to the worker
    become strings.
    """

    def __init__(self, path: str, limit: int = CACHE_LIMIT):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tok, self.limit = Tokenizer.from_file(path), limit
        self.added = [t.content for t in self.tok.get_added_tokens_decoder().values()]
        self.space_led = np.zeros(self.tok.get_vocab_size(), bool)
        for token, i in self.tok.get_vocab().items():
            self.space_led[i] = token[0] == "\u0120"  # the byte-level alphabet's space
        self._clear()

    def _clear(self):
        self.table = WordTable(self.limit)
        self.flat, self.offsets, self.odd = np.empty(0, np.uint32), np.zeros(1, np.int64), np.zeros(0, bool)

    def _tokens(self, words: list[str], head: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(ids, ids per word, odd) of new words: heads of texts each alone, others joined by spaces, as
        a token that begins with a space begins a word."""
        odd = np.zeros(len(words), bool)
        if head or SPACE_MEETS_SPACE.search(" " + " ".join(words) + " "):
            odd = np.fromiter((w != w.strip() or not (w or head) for w in words), bool, len(words))
        plain = [w for w, o in zip(words, odd.tolist(), strict=True) if not o]
        size = np.zeros(len(words), np.int64)
        if head:
            got = [np.array(e.ids, np.uint32) for e in self.tok.encode_batch_fast(plain, add_special_tokens=False)]
            size[~odd] = [len(g) for g in got]
            return np.concatenate([np.empty(0, np.uint32), *got]), size, odd
        texts = [" " + " ".join(plain[i: i + 1000]) for i in range(0, len(plain), 1000)]
        got = [np.array(e.ids, np.uint32) for e in self.tok.encode_batch_fast(texts, add_special_tokens=False)]
        flat = np.concatenate([np.empty(0, np.uint32), *got])
        begin = np.flatnonzero(self.space_led[flat])
        if len(begin) != len(plain):
            raise AssertionError("words and tokens do not line up")
        size[~odd] = np.diff(np.append(begin, len(flat)))
        return flat, size, odd

    def _number(self, data: bytes, start: np.ndarray, end: np.ndarray, head: np.ndarray) -> np.ndarray:
        """Every word's number; new words are learnt."""
        first, second, size = word_keys(np.frombuffer(data, np.uint8), start, end)
        key = first, second, (2 * size + head).astype(np.uint32)
        word = self.table.find(key)
        unknown = np.flatnonzero(word < 0)
        if len(unknown):
            back, one = numbered(*[k[unknown] for k in key])
            new = unknown[one]
            new_head = head[new].astype(bool)
            numbers = np.empty(len(new), np.int64)
            for kind in (False, True):
                at = np.flatnonzero(new_head == kind)
                if len(at):
                    words = [data[a:b].decode("utf-8", "surrogatepass") for a, b in zip(start[new[at]].tolist(), end[new[at]].tolist(), strict=True)]
                    flat, lengths, odd = self._tokens(words, kind)
                    numbers[at] = len(self.odd) + np.arange(len(at))
                    self.flat = np.concatenate([self.flat, flat])
                    self.offsets = np.concatenate([self.offsets, self.offsets[-1] + np.cumsum(lengths)])
                    self.odd = np.concatenate([self.odd, odd])
            if (len(self.odd) + len(new)) > 0.7 * len(self.table.value):
                self.table = self.table.grown(2 * (len(self.odd) + len(new)))
            self.table.insert(tuple(k[new] for k in key), numbers.astype(np.int32))
            word[unknown] = numbers[back]
        return word

    def encode(self, texts: list[str], end_id: int) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts, each followed by ``end_id``; lengths)."""
        if not texts:
            return np.empty(0, np.uint32), np.empty(0, np.int64)
        if len(self.odd) > self.limit:
            self._clear()
        special = np.fromiter((any(x in t for x in self.added) for t in texts), bool, len(texts))
        data = b"\xff".join([b"" if x else t.encode("utf-8", "surrogatepass") for t, x in zip(texts, special.tolist(), strict=True)]) + b"\xff"  # a byte that UTF-8 has not
        buffer = np.frombuffer(data, np.uint8)
        end = np.flatnonzero((buffer == 32) | (buffer == 255))
        start = np.concatenate([[0], end[:-1] + 1])
        last = buffer[end] == 255
        head = np.concatenate([[True], last[:-1]])
        if len(end) > self.limit // 2:  # more words than the cache is made for: half the texts at a time
            half = len(texts) // 2
            if half:
                a, b = self.encode(texts[:half], end_id), self.encode(texts[half:], end_id)
                return np.concatenate([a[0], b[0]]), np.concatenate([a[1], b[1]])
        word = self._number(data, start, end, head.astype(np.int64))
        doc_end = np.flatnonzero(last) + 1
        bounds = np.concatenate([[0], doc_end])
        whole = special | (np.diff(np.concatenate([[0], np.cumsum(self.odd[word])])[bounds]) > 0)
        size = self.offsets[word + 1] - self.offsets[word]
        # one place after each document's last word takes the end id
        room = size + last
        ends = np.cumsum(room)
        source = np.repeat(self.offsets[word] - (ends - room), room)
        source += np.arange(len(source))
        at_end = ends[doc_end - 1] - 1
        source[at_end] = 0
        ids = self.flat[source] if len(self.flat) else np.zeros(len(source), np.uint32)
        ids[at_end] = end_id
        cut = np.concatenate([[0], ends])[bounds]
        lengths = np.diff(cut)
        if whole.any():
            which = np.flatnonzero(whole)
            got = self.tok.encode_batch_fast([texts[i] for i in which.tolist()], add_special_tokens=False)
            pieces = np.split(ids, cut[1:-1])
            for i, e in zip(which.tolist(), got, strict=True):
                pieces[i] = np.array([*e.ids, end_id], np.uint32)
            ids, lengths = np.concatenate(pieces), np.array([len(x) for x in pieces], np.int64)
        return ids, lengths


# --- distributed write and read ------------------------------------------------------------------

def encoder(path: str) -> WordEncoder:
    return held(("encoder", path), lambda: WordEncoder(path))


def in_id_ranges(docs: DataFrame, shards: int) -> DataFrame:
    """Rows of ``docs(doc_id, text)`` in ``shards`` partitions of ascending id ranges, each sorted.

    The cut points are approximate quantiles of the id column alone, so the texts are read and
    shuffled once; a range partitioner would read them twice.
    """
    cuts = docs.agg(F.percentile_approx("doc_id", [i / shards for i in range(1, shards)], 10_000).alias("c")).first()["c"] if shards > 1 else []
    cuts = sorted(set(cuts or []))
    shard = F.coalesce(_rank(cuts), F.lit(0)) if cuts else F.lit(0)
    return docs.withColumn("shard", shard.cast("int")).repartitionById(len(cuts) + 1, F.col("shard")).sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "text")


def _rank(cuts: list[int]):
    """Number of sorted cut points below ``doc_id``: first by strides of their number's root, then inside one."""
    stride = max(1, int(len(cuts) ** 0.5))
    below = lambda values: F.aggregate(values, F.lit(0), lambda n, c: n + (c < F.col("doc_id")).cast("int"))
    listed = lambda values: F.array(*[F.lit(c).cast("long") for c in values]) if values else F.array().cast("array<long>")
    return bind(below(listed(cuts[stride - 1:: stride])) * stride, lambda at: at + below(F.slice(listed(cuts), at + 1, stride)))


def write_shards(docs: DataFrame, out: str, vocabulary: str, end_id: int = 0, shards: int | None = None) -> DataFrame:
    """Encode ``docs(doc_id, text)`` into shard files below ``out``; returns the manifest, one row per shard."""
    spark = docs.sparkSession
    shards, schema = shards or shuffle_partitions(spark), to_arrow_schema(StructType.fromDDL(MANIFEST))

    def write(batches):
        import pyarrow as pa
        from pyspark import TaskContext

        task = TaskContext.get()
        fs, folder = filesystem(out)
        fs.create_dir(folder, recursive=True)
        name = f"{folder}/ids-{task.partitionId():06d}-{task.taskAttemptId()}.pfor"
        done = None
        with fs.open_output_stream(name) as stream:
            writer, enc = ShardWriter(stream), encoder(vocabulary)
            for batch in batches:
                for i in range(0, batch.num_rows, 256):
                    part = batch.slice(i, 256)
                    ids, lengths = enc.encode([t or "" for t in part.column("text").to_pylist()], end_id)
                    writer.add(part.column("doc_id").to_pylist(), lengths, ids)
                trim()
            done = writer.close()
        row = {"shard": task.partitionId(), "path": name, **done}
        yield pa.RecordBatch.from_pylist([row], schema)

    manifest = in_id_ranges(docs.select(F.col("doc_id").cast("long"), "text"), shards).mapInArrow(write, MANIFEST)
    path = f"{out}/manifest"
    manifest.write.parquet(path)
    return spark.read.schema(MANIFEST).parquet(path)


def read_shards(manifest: DataFrame) -> DataFrame:
    """Per document of the shard files: doc_id, start, n_tokens, ids_crc32, computed from decoded ids.

    The manifest has one row per shard file; its running totals are summed on the driver.
    """
    spark, rows, start = manifest.sparkSession, [], 0
    for r in sorted(manifest.select("shard", "path", "n_ids", "n_docs").collect()):
        if r["n_docs"]:
            rows.append((r["path"], start))
        start += r["n_ids"]

    def read(batches):
        for batch in batches:
            for path, offset in zip(batch["path"], batch["offset"], strict=True):
                fs, place = filesystem(path)
                with fs.open_input_file(place) as f:
                    shard = ShardReader(f)
                    crc = np.empty(len(shard.docs), np.int64)
                    for i, ids in shard.documents():
                        crc[i] = zlib.crc32(ids.astype("<u4").tobytes())
                    yield pd.DataFrame({
                        "doc_id": pd.array(shard.docs, dtype="Int64").copy() if shard.present.all() else pd.array([int(d) if p else None for d, p in zip(shard.docs, shard.present, strict=True)], dtype="Int64"),
                        "start": shard.starts[:-1] + offset, "n_tokens": shard.lengths, "ids_crc32": crc,
                    })

    files = spark.createDataFrame(rows, "path string, offset long").repartition(max(1, len(rows)))
    return files.mapInPandas(read, "doc_id long, start long, n_tokens long, ids_crc32 long")


def token_ids(spark: SparkSession, docs: DataFrame, vocabulary: str, end_id: int = 0, out: str | None = None) -> DataFrame:
    """Write ``docs`` as shard files and return what they hold per document."""
    return read_shards(write_shards(docs, out or shared_dir(spark, "token-ids"), vocabulary, end_id))
