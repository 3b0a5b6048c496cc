"""SimHash near-duplicates through tables of distances to reference fingerprints.

A fingerprint has 64 bits; two documents are linked when theirs differ in at most two. Distinct
fingerprints are compared, never documents, and every one is described by its Hamming distances to a
fixed set of reference fingerprints (pivots):

* For every pivot r and each of four 16-bit blocks B the set also holds r with B inverted. Half the
  difference of the two distances is the number of bits of B in which a fingerprint departs from r
  (less a constant). Fingerprints that agree on a block agree on all its coordinates, and two that
  differ in at most two bits agree on two of the four blocks. Equal coordinates of a pair of blocks
  are therefore the join key: six keys a fingerprint, none of the links can be missed.
* Candidates whose largest coordinate difference over further pivots exceeds two are discarded (the
  triangle inequality); the survivors are verified by the number of differing bits.
* A key with more than ``bucket`` fingerprints is not paired. Its members are linked through pivots
  that are made for them: each is tied to all fingerprints one bit away. Two differ in at most two bits
  exactly when they share such a pivot (or one is the other's), so ties to the pivot's smallest member
  keep every connection with a row per bit instead of one per pair.

Defined cases: null and empty texts have the fingerprint zero and are linked like any other; repeated
rows share their fingerprint; null ids take part, and are never a component's id unless alone.
"""

from __future__ import annotations

import hashlib
from fractions import Fraction
from itertools import combinations

import numpy as np
import pandas as pd
import pyarrow.dataset as ds
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from .common import connected_components, discard, filesystem, join_hubs, materialise, release, shared_dir

SEED = 42
DISTANCE = 2
BUCKET = 16
BLOCK_MASKS = [0xFFFF << (16 * i) for i in range(4)]
PIVOTS_PER_BLOCK = 16
FILTER_PIVOTS = 24
SIMILARITY = 0.8
FREQUENT = 1_000_000  # shingles that are put last
CROWD = 32
BITMAP = 1 << 23


def references(n: int, purpose: str) -> list[int]:
    """Fixed pseudo-random fingerprints."""
    return [int.from_bytes(hashlib.sha256(f"{purpose}:{i}".encode()).digest()[:8], "little") for i in range(n)]


def signed(x: int) -> int:
    return x - (1 << 64) if x >= 1 << 63 else x


def shingle_hashes(text: str, size: int = 3) -> np.ndarray:
    """XXH64 of every run of ``size`` words (the whole sequence if there are fewer)."""
    words = text.encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return np.empty(0, np.uint64)
    digest = xxhash.xxh64_intdigest
    if len(words) <= size:
        return np.array([digest(b" ".join(words), SEED)], np.uint64)
    line = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])
    spans = zip(starts[: len(words) - size + 1].tolist(), ends[size - 1:].tolist())
    return np.fromiter((digest(line[a:b], SEED) for a, b in spans), np.uint64, len(words) - size + 1)


def fingerprint(hashes: np.ndarray) -> int:
    """Bits set in over half of the hashes."""
    ones = np.zeros(64, np.int64)
    for i in range(0, len(hashes), 65536):
        part = hashes[i: i + 65536]
        ones += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    bits = (2 * ones > len(hashes)).astype(np.uint8)
    return int(np.packbits(bits, bitorder="little").view(np.uint64)[0])


def named_set(text, size: int) -> tuple[int | None, np.ndarray]:
    """(name, distinct hashes in rising order) of a text's shingles; no name without words."""
    found = np.unique(shingle_hashes(text, size).view(np.int64)) if isinstance(text, str) else np.empty(0, np.int64)
    return (signed(xxhash.xxh64_intdigest(found.tobytes(), SEED)) if len(found) else None), found


def fingerprints(docs: DataFrame, shingle: int = 3, set_shingle: int | None = None) -> DataFrame:
    """(doc_id, text_hash, fp[, u]) per row as signed longs, over whole texts. ``u`` names the set of a text's
    shingles of ``set_shingle`` words; it is null without words."""

    def run(batches):
        release()
        for batch in batches:
            for at in range(0, len(batch), 1024):
                part = batch.iloc[at: at + 1024]
                fp = [signed(fingerprint(shingle_hashes(t, shingle))) if isinstance(t, str) else 0 for t in part["text"]]
                out = {"doc_id": part["doc_id"].astype("Int64"), "text_hash": part["text_hash"], "fp": np.array(fp, np.int64)}
                if set_shingle:
                    out["u"] = pd.array([named_set(t, set_shingle)[0] for t in part["text"]], "Int64")
                yield pd.DataFrame(out, index=part.index)

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.xxhash64("text").alias("text_hash"))
    return rows.mapInPandas(run, "doc_id long, text_hash long, fp long" + (", u long" if set_shingle else ""))


def distance(fp: Column, pivot: int) -> Column:
    return F.bit_count(fp.bitwiseXOR(F.lit(signed(pivot)))).cast("byte")


def block_coordinates(fp: Column, block: int) -> list[Column]:
    """Differences of the distances to each pivot and to the pivot with the block inverted."""
    return [(distance(fp, r) - distance(fp, r ^ BLOCK_MASKS[block])).cast("byte") for r in references(PIVOTS_PER_BLOCK, f"block{block}")]


def candidate_keys(fps: DataFrame) -> DataFrame:
    """Six rows a fingerprint: (fp, key), the key over the coordinates of two blocks."""
    blocks = fps.select("fp", *[F.xxhash64(F.lit(b), *block_coordinates(F.col("fp"), b)).alias(f"b{b}") for b in range(4)])
    pairs = F.array(*[F.xxhash64(F.lit(f"{i}{j}"), f"b{i}", f"b{j}") for i, j in combinations(range(4), 2)])
    return blocks.select("fp", F.explode(pairs).alias("key"))


def survivors(pairs: DataFrame, limit: int = DISTANCE) -> DataFrame:
    """Pairs (a, b) whose coordinates differ by at most ``limit`` for every pivot, then verified."""
    apart = F.greatest(*[F.abs(distance(F.col("a"), p) - distance(F.col("b"), p)) for p in references(FILTER_PIVOTS, "filter")])
    return pairs.where(apart <= limit).where(F.bit_count(F.col("a").bitwiseXOR(F.col("b"))) <= limit)


def links(fps: DataFrame, bucket: int = BUCKET) -> DataFrame:
    """Edges (a, b) between distinct fingerprints that keep all links' connections."""
    keyed = materialise(candidate_keys(fps), "simhash-keys")
    sizes = keyed.groupBy("key").agg(F.count("*").alias("n")).where("n > 1")
    shared = keyed.join(sizes, "key")
    small = shared.where(F.col("n") <= bucket)
    grouped = small.groupBy("key").agg(F.sort_array(F.collect_list("fp")).alias("m"))  # at most `bucket` values
    paired = grouped.select(F.posexplode("m").alias("i", "a"), "m").select("a", F.explode(F.slice("m", F.col("i") + 2, bucket)).alias("b"))
    near = survivors(paired.distinct())
    large = shared.where(F.col("n") > bucket).select("fp").distinct()
    tied = F.array(F.col("fp"), *[F.col("fp").bitwiseXOR(F.lit(signed(1 << i))) for i in range(64)])
    tied = large.select("fp", F.explode(tied).alias("pivot"))
    hubs = tied.groupBy("pivot").agg(F.min("fp").alias("hub"), F.count("*").alias("n")).where("n > 1")
    spokes = tied.join(hubs, "pivot").where("fp <> hub").select(F.col("hub").alias("a"), F.col("fp").alias("b"))
    return near.unionByName(spokes).distinct()


def with_components(found: DataFrame, bucket: int = BUCKET) -> DataFrame:
    """``found(doc_id, fp, ...)`` with ``c``, the component's smallest fingerprint, and ``component_id``, the
    smallest id reachable over links."""
    classes = materialise(found.groupBy("fp").agg(F.min("doc_id").alias("first"), F.count("*").alias("n")), "simhash-classes")
    group = connected_components(links(classes.select("fp"), bucket))
    named = classes.join(group, classes["fp"] == group["node"], "left").select("fp", F.coalesce("component", "fp").alias("c"), "first", "n")
    smallest = named.groupBy("c").agg(F.min("first").alias("component_id"))
    return join_hubs(found, named.join(smallest, "c").select("fp", "c", "component_id", "n"), "fp", found.count())


def near_duplicates(docs: DataFrame, shingle: int = 3, bucket: int = BUCKET) -> DataFrame:
    """Per row of ``docs(doc_id, text)``: doc_id, fingerprint (16 hex digits), component_id, fp, text_hash.

    ``component_id`` is the smallest id reachable over links, the document's own included.
    """
    out = with_components(materialise(fingerprints(docs, shingle), "simhash"), bucket)
    return out.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id", "fp", "text_hash")


# --- similar texts: sets of shingles -------------------------------------------------------------
#
# Every set is put into one order shared by all, frequent shingles last. Two sets whose Jaccard similarity
# is t or more share a shingle among the first n - ceil(t n) + 1 of each, so pairs that meet on one of
# these are all that can count. The order decides the cost only, never which pairs are found.


def over_sets(sets: DataFrame, run, schema: str) -> DataFrame:
    """``sets.mapInPandas(run, schema)``. Sets that are made from texts are made by the worker that runs over them:
    two in a row would be two workers a task, which outlive it and then hold models and caches for four."""
    source, make = getattr(sets, "made_from", (sets, iter))
    return source.mapInPandas(lambda batches: run(make(batches)), schema)


def frequent_shingles(sets: DataFrame, chunk: int = 4096, share: int = 2000, most: int = FREQUENT) -> str:
    """Path of the table (t, n) of frequent shingles: those on at least 3 and one in ``share`` of some
    ``chunk`` sets of a task, up to ``most`` of them."""

    def run(batches):
        release()
        parts, held, seen = [], 0, set()

        def counted():
            t, n = np.unique(np.concatenate(parts), return_counts=True)
            often = n >= max(3, held / share)
            return pd.DataFrame({"t": t[often], "n": n[often]})

        for batch in batches:
            for u, s in zip(batch["u"], batch["s"], strict=True):
                if u not in seen:
                    seen.add(u)
                    parts.append(s)
                    held += 1
                if held == chunk:
                    yield counted()
                    parts, held, seen = [], 0, set()
        if held:
            yield counted()

    found = over_sets(sets, run, "t long, n long").groupBy("t").agg(F.sum("n").alias("n"))
    path = shared_dir(sets.sparkSession, "simhash-frequent")
    found.orderBy(F.desc("n"), "t").limit(most).write.parquet(path)
    return path


def prefixes(sets: DataFrame, frequent: str, similarity: Fraction) -> DataFrame:
    """(t, u, n, i, q): the first shingles of every set, its size, the place, and its number of rare ones."""
    above, below = similarity.numerator, similarity.denominator

    def run(batches):
        release()
        fs, place = filesystem(frequent)
        table = ds.dataset(place, filesystem=fs, format="parquet").to_table(["t", "n"])
        order = np.argsort(table["t"].to_numpy())
        often, counts = np.append(table["t"].to_numpy()[order], np.iinfo(np.int64).max), np.append(table["n"].to_numpy()[order], 0)
        last = set()
        for batch in batches:
            out = []
            for u, s in zip(batch["u"], batch["s"], strict=True):
                if u in last:
                    continue
                last.add(u)
                at = np.minimum(np.searchsorted(often, s), len(often) - 1)
                rank = np.where(often[at] == s, counts[at], 0)
                n = len(s)
                first = np.lexsort((s, rank))[: n + above * n // -below + 1]
                out.append((s[first], np.full(len(first), u), np.full(len(first), n), np.arange(len(first)), np.full(len(first), (rank == 0).sum())))
            if len(last) > 100_000:
                last.clear()
            if out:
                yield pd.DataFrame(dict(zip("tuniq", map(np.concatenate, zip(*out, strict=True)), strict=True)))

    return over_sets(sets, run, "t long, u long, n int, i int, q int")


def promising(x: str, y: str, similarity: Fraction) -> Column:
    """Sizes, and what is left of both sets from the places of the shared shingle on, allow the similarity."""
    above, below = similarity.numerator, similarity.denominator
    nx, ny = F.col(f"{x}.n"), F.col(f"{y}.n")
    sizes = (nx * below >= ny * above) & (ny * below >= nx * above)
    return sizes & (F.least(nx - F.col(f"{x}.i"), ny - F.col(f"{y}.i")) * (above + below) >= (nx + ny) * above)


def bitmap(rows: DataFrame, column: str) -> np.ndarray:
    """Which remainders of ``BITMAP`` a column of numbers has: one megabyte, whatever the number of rows."""
    place = F.pmod(column, F.lit(BITMAP)) + 1
    found = rows.select(place.alias("p")).groupBy(F.bitmap_bucket_number("p").alias("b")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("p")).alias("m")).collect()
    bits = np.zeros(BITMAP // 8, np.uint8)
    for r in found:  # at most BITMAP / 32768 of them
        at = (r["b"] - 1) * 4096
        bits[at: at + 4096] = np.frombuffer(r["m"], np.uint8)
    return bits


def shingle_sets(docs: DataFrame, size: int, wanted: DataFrame | None = None) -> DataFrame:
    """(u, s) of the texts of ``docs``, or of those whose hash is among ``wanted(text_hash)`` and a few others.

    Sets are as large as the texts, so they are made anew where they are needed and never written."""
    spark = docs.sparkSession
    sent = None if wanted is None else spark.sparkContext.broadcast(bitmap(wanted, "text_hash"))

    def run(batches):
        release()
        for batch in batches:
            if sent is not None:
                p = np.mod(batch["text_hash"].to_numpy(np.int64), BITMAP)
                batch = batch[(sent.value[p >> 3] >> (p & 7).astype(np.uint8) & 1).astype(bool)]
            for at in range(0, len(batch), 256):
                named = [x for x in (named_set(t, size) for t in batch["text"].iloc[at: at + 256]) if x[0] is not None]
                if named:
                    yield pd.DataFrame({"u": [u for u, _ in named], "s": [x for _, x in named]})

    texts = docs.select("text", F.xxhash64("text").alias("text_hash"))
    out = texts.mapInPandas(run, "u long, s array<long>")
    out.made_from = (texts, run)
    return out


def verified(pairs: DataFrame, fetch, similarity: Fraction) -> DataFrame:
    """Those of ``pairs(a, b)`` whose sets have this Jaccard similarity or more, counted on all their shingles;
    ``fetch(wanted)`` gives the sets (u, s) of wanted names, and others with them."""
    pairs = materialise(pairs.distinct(), "simhash-pairs")
    wanted = materialise(pairs.select(F.explode(F.array("a", "b")).alias("u")).distinct(), "simhash-wanted")
    held = fetch(wanted).join(wanted, "u").groupBy("u").agg(F.first("s").alias("s"))  # both joins reuse its exchange
    both = pairs.join(held.select(F.col("u").alias("a"), F.col("s").alias("sa")), "a").join(held.select(F.col("u").alias("b"), F.col("s").alias("sb")), "b")
    shared = F.size(F.array_intersect("sa", "sb"))
    enough = shared * (similarity.numerator + similarity.denominator) >= (F.size("sa") + F.size("sb")) * similarity.numerator
    out = materialise(both.where(enough).select("a", "b"), "simhash-similar")
    discard(pairs, wanted)
    return out


def within_reach(crowds: DataFrame, similarity: Fraction) -> DataFrame:
    """Rows of ``crowds(t, u, n, i, g, ...)``, a written table, that are ``promising`` with a set as small as the
    smallest of another group on their shingle; the others are so with none."""
    above, below = similarity.numerator, similarity.denominator
    groups = materialise(crowds.groupBy("t", "g").agg(F.min("n").alias("low"), F.count("*").alias("m")), "simhash-groups")
    first = groups.groupBy("t").agg(F.min(F.struct("low", "g")).alias("first"), F.count("*").alias("n"), F.sum("m").alias("rows"))
    beside = join_hubs(groups, first.where("n > 1"), "t", groups.count()).where(F.col("g") != F.col("first.g"))
    lows = beside.groupBy("t").agg(F.min("first").alias("first"), F.min("low").alias("second"), F.min("rows").alias("n"))
    other = F.when(F.col("g") == F.col("first.g"), F.col("second")).otherwise(F.col("first.low"))
    able = (F.col("n") - F.col("i")) * (above + below) >= (F.col("n") + other) * above
    out = materialise(join_hubs(crowds, lows, "t", crowds.count()).where(able).select(*crowds.columns), "simhash-crowds")
    discard(crowds, groups)
    return out


def dealt_crowds(crowds: DataFrame, crowd: int) -> tuple[DataFrame, DataFrame]:
    """(all rows, each with a salt; rows beside the largest group of their shingle, copied to all its salts): any two rows
    of different groups meet. A salt has about the square root of a shingle's rows, so k rows make k ** 1.5 copies at
    most."""
    groups = crowds.groupBy("t", "g").agg(F.count("*").alias("n"))
    sizes = groups.groupBy("t").agg(F.max(F.struct("n", "g"))["g"].alias("home"), F.sum("n").alias("n"))
    sizes = sizes.withColumn("salts", F.ceil(F.col("n") / F.greatest(F.lit(crowd), F.sqrt("n"))).cast("int"))
    sized = materialise(join_hubs(crowds, sizes, "t", crowds.count()), "simhash-sized")
    dealt = sized.withColumn("salt", F.pmod(F.xxhash64("u"), "salts").cast("int"))
    return dealt, sized.where("g <> home").withColumn("salt", F.explode(F.sequence(F.lit(0), F.col("salts") - 1)))


def similar_links(rows: DataFrame, sets: DataFrame, similarity: float = SIMILARITY, crowd: int = CROWD, fetch=None) -> DataFrame:
    """Edges (a, b) that keep all connections of the sets ``sets(u, s)`` with a Jaccard similarity of
    ``similarity`` or more; ``rows(u, c)`` names the group c that a set is in already.

    Shingles that at most ``crowd`` sets meet on give all their pairs. Of the others, all sets are first
    compared with the one that has the fewest rare shingles; those that sizes and places then still allow a
    partner of another group are compared with all such. No pair is left out.
    """
    t, fetch = Fraction(str(similarity)), fetch or (lambda wanted: sets)
    met = prefixes(sets, frequent_shingles(sets), t)
    several = F.count("*").over(W.partitionBy("t"))
    shared = met.withColumn("k", several).where("k > 1").drop("k").dropDuplicates(["t", "u"])
    shared = materialise(shared.withColumn("k", several).where("k > 1").join(rows, "u"), "simhash-shared")
    few, many = shared.where(F.col("k") <= crowd), shared.where(F.col("k") > crowd)
    apart = (F.col("x.t") == F.col("y.t")) & (F.col("x.c") != F.col("y.c"))
    pair = F.least("x.u", "y.u").alias("a"), F.greatest("x.u", "y.u").alias("b")
    near = few.alias("x").join(few.alias("y"), apart & (F.col("x.u") < F.col("y.u")) & promising("x", "y", t)).select(*pair)
    hub = many.groupBy("t").agg(F.min(F.struct("q", "u", "n", "i", "c")).alias("h")).select("t", "h.*")
    star = many.alias("x").join(hub.alias("y"), apart & promising("x", "y", t)).select(*pair)
    edges = verified(near.unionByName(star), fetch, t)
    named = edges.join(rows.select(F.col("u").alias("a"), F.col("c").alias("ca")), "a").join(rows.select(F.col("u").alias("b"), F.col("c").alias("cb")), "b")
    edges = materialise(named.select(F.col("ca").alias("a"), F.col("cb").alias("b")), "simhash-edges")
    group = connected_components(edges)
    left = many.join(group, many["c"] == group["node"], "left").withColumn("g", F.coalesce("component", "c")).drop("node", "component")
    left = within_reach(within_reach(materialise(left, "simhash-crowds"), t), t)
    dealt, copied = dealt_crowds(left, crowd)
    other = (F.col("x.t") == F.col("y.t")) & (F.col("x.salt") == F.col("y.salt")) & (F.col("x.g") != F.col("y.g"))
    other = other & ((F.col("x.g") == F.col("x.home")) | (F.col("x.u") < F.col("y.u")))
    rest = verified(dealt.alias("x").join(copied.alias("y"), other & promising("x", "y", t)).select(*pair), fetch, t)
    rest = rest.join(rows.select(F.col("u").alias("a"), F.col("c").alias("ca")), "a").join(rows.select(F.col("u").alias("b"), F.col("c").alias("cb")), "b")
    return edges.unionByName(rest.select(F.col("ca").alias("a"), F.col("cb").alias("b")))


def representatives(docs: DataFrame, shingle: int = 3, bucket: int = BUCKET, similarity: float | None = SIMILARITY, set_shingle: int = 5) -> DataFrame:
    """One row of ``docs``, all its columns, of each group: that of its smallest id (null after all
    others), of equal ids that of the smallest hash of its text.

    Groups are the components of the contract's links and, with ``similarity``, of texts whose sets of
    ``set_shingle``-word shingles have a Jaccard similarity of that or more: all such pairs, and no others.
    The texts are read five times and never shuffled. Rows are told apart by id and text; of rows that repeat
    entirely one stays.
    """
    read = materialise(fingerprints(docs, shingle, set_shingle if similarity else None), "simhash")
    found = with_components(read, bucket)
    if similarity:
        found = materialise(found, "simhash-rows")
        classes = materialise(found.where("u IS NOT NULL").groupBy("u").agg(F.min("c").alias("c")), "simhash-sets")
        inside = found.select("u", "c").distinct().join(classes.withColumnRenamed("c", "first"), "u").where("c <> first").select(F.col("c").alias("a"), F.col("first").alias("b"))
        texts = read.where("u IS NOT NULL").groupBy("u").agg(F.min("text_hash").alias("text_hash"))
        fetch = lambda wanted: shingle_sets(docs, set_shingle, texts.join(wanted, "u"))
        group = connected_components(inside.unionByName(similar_links(classes, shingle_sets(docs, set_shingle), similarity, fetch=fetch)))
    rows = found.groupBy("c", "doc_id", "text_hash").agg(F.count("*").alias("n"))
    firsts = rows.groupBy("c").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "text_hash", "n")).alias("first"))
    if similarity:
        joined = firsts.join(group, firsts["c"] == group["node"], "left").withColumn("c", F.coalesce("component", "c"))
        firsts = joined.groupBy("c").agg(F.min("first").alias("first"))
    chosen = materialise(firsts.select(F.col("first.doc_id").alias("_id"), F.col("first.text_hash").alias("_h"), F.col("first.n").alias("_n")), "simhash-chosen")
    same = F.col("d.doc_id").cast("long").eqNullSafe(F.col("c._id")) & F.xxhash64("d.text").eqNullSafe(F.col("c._h"))
    kept = docs.alias("d").join(chosen.select("_id", "_h").alias("c"), same, "left_semi")
    return kept.dropDuplicates(["doc_id", "text"]) if chosen.where("_n > 1").limit(1).count() else kept
