"""Token ids as binary files: canonical length-limited Huffman codes from global counts.

A file set has a header (the code lengths of the vocabulary), a row per block of about BLOCK_TOKENS ids and the number of ids
before each part. A block stands alone: ids and sizes of its documents, the coded bits with each document starting at
a byte, and a checkpoint with a bit offset at every LANE_TOKENS ids of a document. Reading takes all checkpoints of some blocks at once and
walks them in step through one table of 2^MAX_BITS entries.
"""

from __future__ import annotations

import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from meshspark.llm.common import kernel, table
from meshspark.llm.tokens import KEEPS, encode
from meshspark.plans.runtime import drop_staged, shared_dir

END_ID = 2
MAX_BITS = 16
BLOCK_TOKENS, LANE_TOKENS = 65_536, 512
#: Ids in a part (a range of document ids) and parts at most: cuts and counts of parts are what the driver holds.
PART_TOKENS, MAX_PARTS = 500_000, 20_000


def code_lengths(counts: np.ndarray, limit: int = MAX_BITS) -> np.ndarray:
    """Optimal code lengths of at most `limit` bits by package-merge; 0 for ids that don't occur.

    Only the number of single ids among the items taken on each level matters: the rarest ones get one more bit there.
    """
    used = np.flatnonzero(counts)
    out = np.zeros(len(counts), np.uint8)
    if len(used) < 2:
        out[used] = 1
        return out
    if len(used) > 1 << limit:
        raise ValueError(f"{len(used)} ids don't fit in codes of {limit} bits")
    order = used[np.argsort(counts[used], kind="stable")]
    weights = counts[order].astype(np.float64)
    single = [np.ones(len(weights), bool)]
    items = weights
    for _ in range(limit - 1):
        packages = items[: len(items) // 2 * 2].reshape(-1, 2).sum(axis=1)
        both = np.concatenate([weights, packages])
        sort = np.argsort(both, kind="stable")
        single.append(sort < len(weights))
        items = both[sort]
    take = 2 * len(weights) - 2
    for level in reversed(single):
        n = int(level[:take].sum())
        out[order[:n]] += 1
        take = 2 * (take - n)
    return out


def canonical(lengths: np.ndarray) -> np.ndarray:
    """Codes in order of (length, id)."""
    codes, code, before = np.zeros(len(lengths), np.uint64), 0, 0
    for n in range(1, int(lengths.max(initial=0)) + 1):
        ids = np.flatnonzero(lengths == n)
        code <<= n - before
        codes[ids] = code + np.arange(len(ids))
        code, before = code + len(ids), n
    return codes


def decode_table(lengths: np.ndarray, limit: int = MAX_BITS) -> tuple[np.ndarray, np.ndarray]:
    """(id, length) by the next `limit` bits."""
    sym, size = np.zeros(1 << limit, np.uint32), np.ones(1 << limit, np.int64)
    codes = canonical(lengths).astype(np.int64)
    ids = np.flatnonzero(lengths)
    for i, first, span in zip(ids.tolist(), (codes[ids] << (limit - lengths[ids].astype(np.int64))).tolist(), (1 << (limit - lengths[ids].astype(np.int64))).tolist()):
        sym[first : first + span], size[first : first + span] = i, lengths[i]
    return sym, size


def lanes(sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(first id, ids) of the lanes of documents of these sizes, laid end to end."""
    each = -(-sizes // LANE_TOKENS)
    doc = np.repeat(np.arange(len(sizes)), each)
    within = (np.arange(len(doc)) - np.repeat(np.cumsum(each) - each, each)) * LANE_TOKENS
    first = np.repeat(np.cumsum(sizes) - sizes, each) + within
    return first, np.minimum(LANE_TOKENS, sizes[doc] - within)


def pack_bits(ids: np.ndarray, sizes: np.ndarray, codes: np.ndarray, lengths: np.ndarray) -> tuple[bytes, np.ndarray, np.ndarray]:
    """(bits, bit offset of each document, bit offset of each id); documents start at bytes."""
    n = lengths[ids].astype(np.int64)
    ends = np.cumsum(n)
    last = np.cumsum(sizes) - 1
    doc_bits = np.diff(np.concatenate([[0], ends[last]])) if len(sizes) else np.zeros(0, np.int64)
    room = -(-doc_bits // 8) * 8
    starts = np.cumsum(room) - room
    at = ends - n + np.repeat(starts - (np.cumsum(doc_bits) - doc_bits), sizes)
    total = int(room.sum())
    word, off = at >> 5, at & 31
    window = codes[ids] << (64 - off - n).astype(np.uint64)
    words = total // 32 + 2
    buf = np.bincount(word, (window >> np.uint64(32)).astype(np.float64), words) + np.bincount(word + 1, (window & np.uint64(0xFFFFFFFF)).astype(np.float64), words)
    return buf.astype(np.uint64).astype(">u4").tobytes()[: total // 8], starts, at


def unpack_bits(bits: bytes, offsets: np.ndarray, counts: np.ndarray, firsts: np.ndarray, total: int, sym: np.ndarray, size: np.ndarray) -> np.ndarray:
    """The ids of all lanes: lane i has counts[i] ids from bit offsets[i], which go to firsts[i] onwards."""
    raw = np.frombuffer(bits + b"\0\0\0", np.uint8).astype(np.int32)
    window = (raw[:-2] << 16) | (raw[1:-1] << 8) | raw[2:]
    out = np.zeros(total, np.uint32)
    order = np.argsort(-counts, kind="stable")
    at, place, n = offsets[order].copy(), firsts[order], counts[order]
    alive = np.searchsorted(-n, -np.arange(int(n.max(initial=0))), side="left")  # lanes with more than step ids
    for step, k in enumerate(alive.tolist()):
        p = at[:k]
        peek = (window[p >> 3] >> (8 - (p & 7))) & 0xFFFF
        out[place[:k] + step] = sym[peek]
        p += size[peek]
    return out


def write_tokens(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", end_id: int = END_ID, vocabulary: str | None = None) -> None:
    """Encode whole texts and write them under path in ascending order of the id (nulls first).

    A null or empty text is its end id alone; rows with the same id follow each other in any order; an empty table gives
    empty files. The shuffle that puts documents in order carries coded bits, not ids.
    """
    spark = docs.sparkSession
    kind = docs.schema[id_col].dataType.simpleString()

    def rows(keys: list, texts: list) -> dict:
        ids = encode(texts, end_id, vocabulary)
        return {"k": keys, "n": [len(x) for x in ids], "ids": [x.astype("<u2").tobytes() if not len(x) or x.max() < 65_536 else b"\1" + x.astype("<u4").tobytes() for x in ids]}

    held = f"{shared_dir(spark)}/ids-{uuid.uuid4().hex}"
    kernel(docs, rows, f"k {kind}, n long, ids binary", id_col, text_col, KEEPS).write.option("compression", "zstd").parquet(held)
    ids = spark.read.schema(f"k {kind}, n long, ids binary").parquet(held)
    ids._staged_path = held

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(0, np.int64)
        for batch in batches:
            for raw in batch.column(0).to_pylist():
                more = np.bincount(_ids(raw))
                if len(more) > len(total):
                    total = np.concatenate([total, np.zeros(len(more) - len(total), np.int64)])
                total[: len(more)] += more
        some = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(some, pa.int64()), pa.array(total[some], pa.int64())], names=["id", "n"])

    counts = {r["id"]: r["n"] for r in ids.select("ids").mapInArrow(count, "id long, n long").groupBy("id").agg(F.sum("n").alias("n")).collect()}
    total = sum(counts.values())
    by_id = np.zeros(max(counts, default=0) + 1, np.int64)
    by_id[list(counts)] = list(counts.values())
    lengths = code_lengths(by_id)
    codes = canonical(lengths)

    parts = int(min(MAX_PARTS, max(1, total // PART_TOKENS)))
    cuts = sorted(set(ids.where("k IS NOT NULL").agg(F.percentile_approx("k", [i / parts for i in range(1, parts)], 100_000).alias("c")).first()["c"] or [])) if parts > 1 else []
    # the number of cuts below the id: binary search as built-in expressions
    part = F.lit(0) if not cuts else F.when(F.col("k").isNull(), 0).otherwise(F.expr(f"aggregate(sequence(1, {len(cuts).bit_length()}), named_struct('lo', 0, 'hi', {len(cuts)}), (s, i) -> if(s.lo >= s.hi, s, if(element_at(cuts, cast((s.lo + s.hi) div 2 as int) + 1) < k, named_struct('lo', cast((s.lo + s.hi) div 2 + 1 as int), 'hi', s.hi), named_struct('lo', s.lo, 'hi', cast((s.lo + s.hi) div 2 as int)))), s -> s.lo)"))
    if cuts:
        ids = ids.withColumn("cuts", F.lit(cuts))

    def coded(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                b = batch.slice(at, 256)
                each = [_ids(x) for x in b.column(2).to_pylist()]
                sizes = np.array([len(x) for x in each])
                bits, starts, places = pack_bits(np.concatenate(each), sizes, codes, lengths)
                ends = np.append(starts[1:] // 8, len(bits))
                first, _ = lanes(sizes)
                doc = np.repeat(np.arange(len(sizes)), -(-sizes // LANE_TOKENS))
                marks = np.split(places[first] - starts[doc], np.cumsum(-(-sizes // LANE_TOKENS))[:-1])
                yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array([bits[s // 8 : e] for s, e in zip(starts.tolist(), ends.tolist())], pa.binary()), pa.array(marks, pa.list_(pa.int64())), b.column(3)], names=["k", "n", "bits", "marks", "part"])

    bits = ids.select("k", "n", "ids", part.cast("int").alias("part")).mapInArrow(coded, f"k {kind}, n long, bits binary, marks array<long>, part int")
    ordered = bits.repartition(max(1, min(parts, 4 * int(spark.conf.get("spark.sql.shuffle.partitions")))), "part").sortWithinPartitions("part", "k")

    def blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list = []
        state = {"part": None, "seq": 0, "before": 0, "tokens": 0}

        def flush() -> Iterator[pa.RecordBatch]:
            if held:
                sizes = [h[1] for h in held]
                at = np.cumsum([0] + [8 * len(h[2]) for h in held])[:-1].tolist()
                marks = [m + s for h, s in zip(held, at) for m in h[3]]
                cols = [[state["part"]], [state["seq"]], [state["before"]], [sum(sizes)], [[h[0] for h in held]], [sizes], [marks], [b"".join(h[2] for h in held)]]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, types)], names=names)
                state.update(seq=state["seq"] + 1, before=state["before"] + sum(sizes), tokens=0)
                held.clear()

        names, types = ["part", "seq", "before", "tokens", "docs", "sizes", "marks", "bits"], None
        for batch in batches:
            types = types or [pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.list_(batch.schema.field(0).type), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.binary()]
            for at in range(0, batch.num_rows, 256):
                for k, n, raw, marks, p in zip(*(c.to_pylist() for c in batch.slice(at, 256).columns)):
                    if p != state["part"]:
                        yield from flush()
                        state.update(part=p, seq=0, before=0, tokens=0)
                    held.append((k, n, raw, marks))
                    state["tokens"] += n
                    if state["tokens"] >= BLOCK_TOKENS:
                        yield from flush()
        yield from flush()

    ordered.mapInArrow(blocks, f"part int, seq int, before long, tokens long, docs array<{kind}>, sizes array<long>, marks array<long>, bits binary").write.option("compression", "none").parquet(f"{path}/blocks")
    sums = sorted(spark.read.parquet(f"{path}/blocks").groupBy("part").agg(F.sum("tokens").alias("n")).collect())
    starts = np.cumsum([0] + [r["n"] for r in sums])[:-1].tolist()
    spark.createDataFrame([(r["part"], s) for r, s in zip(sums, starts)], "part int, first long").coalesce(1).write.parquet(f"{path}/parts")
    spark.createDataFrame([(end_id, lengths.tobytes())], "end_id int, code_lengths binary").coalesce(1).write.parquet(f"{path}/header")
    drop_staged(ids)


def _ids(raw: bytes) -> np.ndarray:
    """Ids as they are kept between the steps: two bytes each, or four behind a byte that makes the length odd."""
    return np.frombuffer(raw, "<u4", offset=1) if len(raw) % 2 else np.frombuffer(raw, "<u2")


def read_tokens(spark: SparkSession, path: str, with_ids: bool = False) -> DataFrame:
    """One row per document of a file set: k, start, n_tokens, ids_crc32 and, if asked for, the ids."""
    lengths = np.frombuffer(spark.read.parquet(f"{path}/header").first()["code_lengths"], np.uint8)
    blocks = spark.read.parquet(f"{path}/blocks").join(spark.read.parquet(f"{path}/parts"), "part")
    kind = blocks.schema["docs"].dataType.elementType.simpleString()
    made: list = []

    def decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if not made:
            made.append(decode_table(lengths))
        for batch in batches:
            for at in range(0, batch.num_rows, 16):
                docs, sizes, marks, bits, before = (c.to_pylist() for c in batch.slice(at, 16).columns)
                shift = np.cumsum([0] + [8 * len(b) for b in bits])[:-1]
                offsets = np.concatenate([np.array(m, np.int64) + s for m, s in zip(marks, shift)])
                flat = np.array([n for s in sizes for n in s], np.int64)
                firsts, counts = lanes(flat)
                ids = unpack_bits(b"".join(bits), offsets, counts, firsts, int(flat.sum()), *made[0])
                ends = np.cumsum(flat)
                starts = np.concatenate([b + np.cumsum([0, *s[:-1]]) for b, s in zip(before, sizes)])
                each = [ids[e - n : e] for e, n in zip(ends.tolist(), flat.tolist())]
                cols = [pa.array([k for d in docs for k in d], batch.schema.field(0).type.value_type), pa.array(starts, pa.int64()), pa.array(flat, pa.int64()), pa.array([zlib.crc32(x.astype("<u4").tobytes()) for x in each], pa.int64())]
                names = ["k", "start", "n_tokens", "ids_crc32"]
                if with_ids:
                    cols.append(pa.array([x.astype(np.int64) for x in each], pa.list_(pa.int64())))
                    names.append("ids")
                yield pa.RecordBatch.from_arrays(cols, names=names)

    return blocks.select("docs", "sizes", "marks", "bits", (F.col("first") + F.col("before")).alias("before")).mapInArrow(decode, f"k {kind}, start long, n_tokens long, ids_crc32 long" + ", ids array<long>" * with_ids)


def op5_token_file(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = f"{shared_dir(spark)}/token-file-{uuid.uuid4().hex}"
    write_tokens(table(spark, sf_dir, "documents"), path)
    return read_tokens(spark, path).withColumnRenamed("k", "doc_id")
