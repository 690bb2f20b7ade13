"""Similarity join on word shingles by parity sketches.

A text's set of shingles is dealt into blocks by hash, and each block keeps the XOR of its shingles' hashes: a sketch of parity words. One
shingle more or less changes one word, so the number of words in which two sketches differ is at most the symmetric difference of the sets. Sets
of one size band whose Jaccard similarity reaches the threshold differ in at most d shingles; with more than d
blocks they must agree in one. Sets therefore meet on equal (band, block, word), a finer parity sketch of SKETCH_BITS
bits gives a second lower bound, and what is left is verified on the sets.

Components, not pairs, are the result, and no bucket is ever expanded into all its pairs: equal sets are one class; in a bucket
each class is first held against the least one, and only where a bucket still holds several components are the rest held against it, by their sketches first.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from meshspark.llm.common import connected_components, cuts_of, kernel, table
from meshspark.llm.memory import give_back, keep_only
from meshspark.plans.runtime import drop_staged, release, stage

WORDS, PERCENT = 4, 85
#: Largest over least size of a band.
BAND_RATIO = 1.5
SKETCH_BITS = 512
#: Bits of the sketch by which pairs are screened before their sets are brought together.
SCREEN_BITS = 4096
SKETCH = [f"x{i}" for i in range(SKETCH_BITS // 64)]
#: Bits of the bitmap that screens documents for candidates: a fixed size.
BITMAP_BITS = 1 << 23

_ODD1, _ODD2, _ODD3 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers that spreads every bit."""
    x = (x ^ (x >> np.uint64(30))) * _ODD2
    x = (x ^ (x >> np.uint64(27))) * _ODD3
    return x ^ (x >> np.uint64(31))


def shingles(text: str | None, words: int = WORDS) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the shingles: runs of `words` words, or all words if there are fewer; none without words."""
    split = (text or "").encode("utf-8", "surrogatepass").lower().split()
    n = len(split)
    if not n:
        return np.zeros(0, np.uint64)
    h = np.fromiter(map(xxhash.xxh3_64_intdigest, split), np.uint64, n)
    width = min(n, words)
    out = np.full(n - width + 1, width, np.uint64)
    with np.errstate(over="ignore"):
        for i in range(width):
            out = mix(out * _ODD1 + h[i : n - width + 1 + i])
    return np.unique(out)


def bands(percent: int = PERCENT, upto: int = 1 << 40) -> list[tuple[int, int]]:
    """(least size, blocks) of each band. Blocks: one more than sets of the band may differ in, and some that may be empty."""
    out, low = [], 1
    while low < upto:
        after = max(low + 1, int(low * BAND_RATIO))
        most = 2 * (after - 1) * (100 - percent) // (100 + percent)
        out.append((low, most + 1 + 2 * (most > 0) + (most + 1) // 8))
        low = after
    return out


def own_bands(n: int, layout: list[tuple[int, int]], percent: int) -> list[tuple[int, int, int]]:
    """(band, blocks, most shingles by which linked sets of the band differ) for a set of n: its own, and the next if larger partners may be there."""
    own = int(np.searchsorted(np.array([b[0] for b in layout]), n, side="right")) - 1
    each = [band for band in (own, own + 1) if band == own or 100 * n >= percent * layout[band][0]]
    return [(band, layout[band][1], 2 * (layout[band + 1][0] - 1) * (100 - percent) // (100 + percent)) for band in each]


def block_of(s: np.ndarray, blocks: int) -> np.ndarray:
    return ((s >> np.uint64(24)) % np.uint64(blocks)).astype(np.int64)


def keys_of(s: np.ndarray, layout: list[tuple[int, int]], percent: int = PERCENT) -> np.ndarray:
    """Join keys of a set in its bands; the lowest bit is the band's.

    Empty blocks give no key: sets that agree only in empty blocks have more of these than the layout adds to the
    difference allowed for, and such sets alone give keys for them too.
    """
    out = []
    with np.errstate(over="ignore"):
        for band, blocks, most in own_bands(len(s), layout, percent):
            block = block_of(s, blocks)
            order = np.argsort(block, kind="stable")
            at = block[order]
            starts = np.flatnonzero(np.append(True, at[1:] != at[:-1]))
            word = np.bitwise_xor.reduceat(mix(s[order] + _ODD1), starts)
            which = at[starts]
            if len(which) <= most:
                empty = np.setdiff1d(np.arange(blocks), which)
                which, word = np.concatenate([which, empty]), np.concatenate([word, np.zeros(len(empty), np.uint64)])
            key = mix(word ^ mix((np.uint64(band) << np.uint64(40)) + which.astype(np.uint64) + np.uint64(1)))
            out.append(key & ~np.uint64(1) | np.uint64(band & 1))
    return np.concatenate(out)


def spares(s: np.ndarray, layout: list[tuple[int, int]], percent: int = PERCENT) -> list[int]:
    """How many of a set's keys are spare, by the lowest bit of the key.

    Linked sets agree in blocks - most blocks of a band at least, of which as many may be without a key as are empty. So they
    share blocks - most - empty keys, and of these all but one may be left out: the same ones of both sets, the last in any one order of keys.
    """
    out = [0, 0]
    for band, blocks, most in own_bands(len(s), layout, percent):
        out[band & 1] = max(0, len(np.unique(block_of(s, blocks))) - most - 1)
    return out


def parity_bits(s: np.ndarray, bits: int = SKETCH_BITS) -> np.ndarray:
    """The set's parity sketch: every shingle turns one of the bits; as 64-bit numbers."""
    odd = np.bincount((s % np.uint64(bits)).astype(np.int64), minlength=bits) & 1
    return np.packbits(odd.astype(np.uint8)).view(np.int64)


def _sets(docs: DataFrame, ids: str, text: str, screen: np.ndarray, words: int, percent: int) -> DataFrame:
    """id, n, spare keys by band, sketch, set of the documents whose bit is in the screen."""
    layout = bands(percent)
    kind = docs.schema[ids].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keep_only()
        for batch in batches:
            bit = batch.column(2).to_numpy(zero_copy_only=False)
            batch = batch.filter(pa.array(((screen[bit >> 3] >> (bit & 7)) & 1).astype(bool)))
            for part in cuts_of(batch, 1):
                sets = [shingles(t, words) for t in part.column(1).to_pylist()]
                bits = np.array([parity_bits(s) for s in sets], np.int64).reshape(len(sets), len(SKETCH))
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([len(s) for s in sets], pa.int64()), pa.array([spares(s, layout, percent) if len(s) else [0, 0] for s in sets], pa.list_(pa.int32())), *[pa.array(x) for x in bits.T.copy()], pa.array([parity_bits(s, SCREEN_BITS) for s in sets], pa.list_(pa.int64())), pa.array([s.view(np.int64) for s in sets], pa.list_(pa.int64()))], names=["id", "n", "spare", *SKETCH, "screen", "s"])
            give_back()

    return docs.where(F.col(ids).isNotNull()).select(F.col(ids).alias("id"), F.col(text).cast("string").alias("t"), F.pmod(F.xxhash64(ids), F.lit(BITMAP_BITS)).alias("bit")).mapInArrow(run, f"id {kind}, n long, spare array<int>, {', '.join(f'{x} long' for x in SKETCH)}, screen array<long>, s array<long>")


def bitmap_of(ids: DataFrame, col: str) -> np.ndarray:
    bit = F.pmod(F.xxhash64(col), F.lit(BITMAP_BITS)) + 1  # Spark's buckets are whole for numbers from 1 on; 0 has one by itself
    out = np.zeros(BITMAP_BITS // 8, np.uint8)
    each = 4096
    for r in ids.select(bit.alias("b")).groupBy(F.bitmap_bucket_number("b").alias("at")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("b")).alias("bits")).collect():
        raw = np.frombuffer(r["bits"], np.uint8)
        first = (r["at"] - 1) * 8 * each
        on = first + np.flatnonzero(np.unpackbits(raw, bitorder="little"))
        np.bitwise_or.at(out, on >> 3, (1 << (on & 7)).astype(np.uint8))
    return out


def _may_link(percent: int) -> str:
    """SQL over n_a, n_b and both sketches: sizes and the sketches' Hamming distance leave room for a link."""
    differ = " + ".join(f"bit_count({x}_a ^ {x}_b)" for x in SKETCH)
    return f"100 * least(n_a, n_b) >= {percent} * greatest(n_a, n_b) AND ({differ}) * {100 + percent} <= (n_a + n_b) * {100 - percent}"


def _sketched(rows: DataFrame, sets: DataFrame, side: str) -> DataFrame:
    return rows.join(sets.select(F.col("id").alias(side), F.col("n").alias(f"n_{side}"), *[F.col(x).alias(f"{x}_{side}") for x in SKETCH]), side)


def _verify(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Those of the pairs (a, b) that are linked: wide sketches first, sets for those that are left."""
    near = pairs
    for side in ("a", "b"):
        near = near.join(sets.select(F.col("id").alias(side), F.col("n").alias(f"n_{side}"), F.col("screen").alias(f"x_{side}")), side)
    differ = F.aggregate(F.zip_with("x_a", "x_b", lambda x, y: F.bit_count(x.bitwiseXOR(y))), F.lit(0), lambda t, x: t + x)
    near = near.where(f"100 * least(n_a, n_b) >= {percent} * greatest(n_a, n_b)").where(differ * (100 + percent) <= (F.col("n_a") + F.col("n_b")) * (100 - percent)).select("a", "b")
    full = near
    for side in ("a", "b"):
        full = full.join(sets.select(F.col("id").alias(side), F.col("s").alias(f"s_{side}")), side)
    common = F.size(F.array_intersect("s_a", "s_b"))
    return full.where(common * (100 + percent) >= (F.size("s_a") + F.size("s_b")) * percent).select("a", "b").distinct()


def _marked(pairs: DataFrame, comps: DataFrame, *sides: str) -> DataFrame:
    """pairs with the component of each side as c_<side>."""
    for side in sides:
        pairs = pairs.join(comps.select(F.col("id").alias(side), F.col("component").alias(f"c_{side}")), side, "left").withColumn(f"c_{side}", F.coalesce(f"c_{side}", side))
    return pairs


def similar_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = WORDS, percent: int = PERCENT) -> DataFrame:
    """One row per input row: id, n_shingles, component_id (least id reachable by links, itself included).

    Links hold between sets of word shingles whose Jaccard similarity is at least percent / 100, exactly. Null, empty and wordless
    texts have no shingles and link with nothing. Rows that repeat an id are one document. A row without an id has no
    component. Texts are read whole; an empty table gives no rows.
    """
    layout = bands(percent)
    kind = docs.schema[id_col].dataType.simpleString()

    def rows(ids: list, texts: list) -> dict:
        sets = [shingles(t, words) for t in texts]
        return {"k": ids, "n": [len(s) for s in sets], "cls": [xxhash.xxh3_128_digest(s.tobytes()) for s in sets], "keys": [keys_of(s, layout, percent).view(np.int64) if len(s) else None for s in sets]}

    seen = stage(kernel(docs, rows, f"k {kind}, n long, cls binary, keys array<long>", id_col, text_col), "sketches")
    linked = seen.where("k IS NOT NULL AND n > 0")
    classes = stage(linked.groupBy("cls").agg(F.min("k").alias("rep")), "classes")
    words_of = linked.join(classes, (linked["cls"] == classes["cls"]) & (linked["k"] == classes["rep"])).select("rep", F.explode("keys").alias("key"))
    in_bucket = Window.partitionBy("key")
    slim = stage(seen.select("k", "n", "cls"), "sizes")
    met = stage(words_of.withColumn("pivot", F.min("rep").over(in_bucket)).withColumn("last", F.max("rep").over(in_bucket)).where("pivot <> last").select("key", "rep", "pivot"), "buckets")
    drop_staged(seen)
    release(docs.sparkSession)
    seen = slim

    sets = stage(_sets(docs, id_col, text_col, bitmap_of(met, "rep"), words, percent), "sets")
    votes = stage(met.where("rep <> pivot").groupBy(F.col("rep").alias("a"), F.col("pivot").alias("b")).agg(F.count("*").alias("n")), "votes")
    release(docs.sparkSession)
    # first the pivot that a class meets most often, then the pivots of other components, then the rest of a bucket
    first = stage(_verify(votes.groupBy("a").agg(F.max_by("b", F.struct("n", "b")).alias("b")), sets, percent), "links")
    comps = stage(connected_components(first), "comps")
    release(docs.sparkSession)
    more = _marked(votes, comps, "a", "b").where("c_a <> c_b").select("a", "b")
    second = stage(first.union(_verify(more, sets, percent)), "links")
    comps = stage(connected_components(second), "comps")
    release(docs.sparkSession)
    members = stage(_marked(met.select("key", "rep"), comps, "rep"), "members")
    drop_staged(met)
    by_comp = members.groupBy("key", "c_rep").agg(F.count("*").alias("n"))
    mixed = by_comp.groupBy("key").agg(F.count("*").alias("m"), F.max_by("c_rep", F.struct("n", "c_rep")).alias("top"), F.sum("n").alias("size")).where("m > 1").select("key", "top", "size")
    # a linked pair of two components meets in mixed buckets alone: each class leaves out its spare keys, those of the largest buckets
    rank = F.row_number().over(Window.partitionBy("rep", F.col("key").bitwiseAND(F.lit(1))).orderBy(F.desc("size"), "key"))
    kept = members.join(mixed, "key").join(sets.select(F.col("id").alias("rep"), "spare"), "rep").withColumn("rank", rank).where(F.col("rank") > F.element_at("spare", (F.col("key").bitwiseAND(F.lit(1)) + 1).cast("int")))
    inside = stage(kept.select("key", "rep", "c_rep", "top"), "mixed")
    drop_staged(members)
    release(docs.sparkSession)
    rest = _sketched(inside.where("c_rep <> top").select("key", F.col("rep").alias("a"), F.col("c_rep").alias("c_a"), "top"), sets, "a")
    others = _sketched(inside.select("key", F.col("rep").alias("b"), F.col("c_rep").alias("c_b")), sets, "b")
    # sketches are compared in the join itself: what it gives is only what may link
    open_pairs = rest.join(others, (rest["key"] == others["key"]) & F.expr("c_a <> c_b AND (c_b = top OR a < b)") & F.expr(_may_link(percent))).select("a", "b").distinct()
    open_pairs = stage(open_pairs, "open")
    release(docs.sparkSession)
    tried = votes.select("a", "b").union(votes.select(F.col("b").alias("a"), F.col("a").alias("b")))
    third = stage(second.union(_verify(open_pairs.join(tried, ["a", "b"], "left_anti"), sets, percent)), "links")
    comps = connected_components(third)

    roots = _marked(classes.withColumnRenamed("rep", "a"), comps, "a").select(F.col("cls").alias("c"), F.col("c_a").alias("component_id"))
    out = seen.select("k", "n", F.when(F.col("k").isNotNull() & (F.col("n") > 0), F.col("cls")).alias("cls")).join(roots, F.col("cls") == F.col("c"), "left")
    return out.select(F.col("k").alias(id_col), F.col("n").alias("n_shingles"), F.coalesce("component_id", "k").alias("component_id"))


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = WORDS, percent: int = PERCENT) -> DataFrame:
    """The rows of docs whose id is their component's, once each; rows without an id or without words all stay.

    Of rows that repeat an id, which count as one document, the least by its columns in order stays. Only ids are shuffled to find
    such rows, not texts.
    """
    found = similar_components(docs, id_col, text_col, words, percent).where(F.col(id_col) != F.col("component_id")).select(F.col(id_col).alias("__gone")).distinct()
    twice = docs.where(F.col(id_col).isNotNull()).groupBy(F.col(id_col).alias("__twice")).agg(F.count("*").alias("__n")).where("__n > 1").select("__twice")
    left = docs.join(found, docs[id_col] == F.col("__gone"), "left_anti")
    once = left.join(twice, left[id_col] == F.col("__twice"), "left_anti")
    least = left.join(twice, left[id_col] == F.col("__twice"), "left_semi").groupBy(id_col).agg(F.min(F.struct(*docs.columns)).alias("__row")).select("__row.*")
    return once.unionByName(least)


def op7_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return similar_components(table(spark, sf_dir, "documents"))
