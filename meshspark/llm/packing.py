"""Packing of documents into sequences by bin completion on the histogram of lengths.

However many documents there are, they have at most `capacity` different lengths. The plan is therefore made on counts of lengths, on
the driver, from at most `capacity` numbers. Best-fit packing and a greedy completion of bins are the first incumbents. Then a
branch and bound goes depth first over the undominated fillings around the largest length left, each used as often as the counts allow
or less often, and turns back where the waste leaves no room for fewer bins than the incumbent's; it ends at the lower bound, when all
is searched, or after SEARCH_NODES nodes. Pieces then find their place by their rank among those of the same length, in parallel.
"""

from __future__ import annotations

import zlib
from bisect import bisect_right
from collections import Counter
from collections.abc import Iterator
from itertools import accumulate

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from meshspark.llm.common import kernel, table
from meshspark.llm.tokens import KEEPS, encode
from meshspark.plans.runtime import stage

CAPACITY, END_ID = 2048, 0
#: Nodes that the greedy search for one filling may visit before the best found stands, and nodes of the branch and bound.
NODES, SEARCH_NODES = 4000, 400_000
#: Pieces in a bucket of the ranking, about.
BUCKET_ROWS = 2_000

Plan = list[tuple[tuple[int, ...], int]]  # lengths of a bin, longest first, and how many bins are filled so


def completion(room: int, lengths: list[int], counts: dict[int, int], nodes: int = NODES) -> tuple[int, ...]:
    """The filling of room by the multiset with least waste; of those, the one with the largest pieces.

    A filling that leaves room for a piece at hand is dominated and never kept, since adding the piece wastes less. A branch
    is cut when even all that's left of the smaller pieces can't beat the waste found, and the search ends at waste nought.
    """
    best, waste = (), room
    total = [0]
    for x in lengths:
        total.append(total[-1] + x * counts[x])
    left = [nodes]
    taken: list[int] = []

    def search(free: int, top: int) -> bool:
        nonlocal best, waste
        if free < waste:
            best, waste = tuple(taken), free
        if not waste:
            return True
        at = min(top, bisect_right(lengths, free) - 1)
        while at >= 0:
            left[0] -= 1
            if left[0] < 0 or free - total[at + 1] >= waste:
                return left[0] < 0
            x = lengths[at]
            if counts[x]:
                counts[x] -= 1
                taken.append(x)
                done = search(free - x, at)
                taken.pop()
                counts[x] += 1
                if done:
                    return True
            at -= 1
        return False

    search(room, len(lengths) - 1)
    return best


def bin_completion(histogram: dict[int, int], capacity: int) -> Plan:
    counts = {x: n for x, n in sorted(histogram.items()) if n}
    lengths = list(counts)
    plan: Plan = []
    while lengths:
        top = lengths[-1]
        counts[top] -= 1
        rest = completion(capacity - top, lengths, counts)
        counts[top] += 1
        need: dict[int, int] = {}
        for x in (top, *rest):
            need[x] = need.get(x, 0) + 1
        times = min(counts[x] // n for x, n in need.items())
        plan.append(((top, *rest), times))
        for x, n in need.items():
            counts[x] -= n * times
            if not counts[x]:
                lengths.remove(x)
    return plan


def best_fit(histogram: dict[int, int], capacity: int) -> Plan:
    """Best-fit decreasing on counts: pieces of a length go in bulk into the open bins with the least room that holds them."""
    bins: dict[int, dict[tuple[int, ...], int]] = {}  # room left -> fillings and how many
    for x in sorted((k for k, n in histogram.items() if n), reverse=True):
        n = histogram[x]
        while n:
            room = min((r for r in bins if r >= x), default=None)
            if room is None:
                each = min(capacity // x, n)
                whole, n = n // each, n % each
                at = bins.setdefault(capacity - x * each, {})
                at[(x,) * each] = at.get((x,) * each, 0) + whole
                continue
            filling, many = bins[room].popitem()
            each = min(room // x, n)
            used = min(many, n // each)
            if many > used:
                bins[room][filling] = many - used
            if not bins[room]:
                del bins[room]
            at = bins.setdefault(room - x * each, {})
            at[filling + (x,) * each] = at.get(filling + (x,) * each, 0) + used
            n -= used * each
    return [(f, n) for fillings in bins.values() for f, n in fillings.items()]


def lower_bound(histogram: dict[int, int], capacity: int) -> int:
    """Bins that no plan can do without: by the total, and by pieces over half a bin with the rest of at least k each."""
    x = np.array(sorted(k for k, n in histogram.items() if n), np.int64)
    n = np.array([histogram[k] for k in x.tolist()], np.int64)
    best = -(-int((x * n).sum()) // capacity)
    for k in x[2 * x <= capacity].tolist():
        large, half, rest = x > capacity - k, (2 * x > capacity) & (x <= capacity - k), (2 * x <= capacity) & (x >= k)
        room = int((n[half] * (capacity - x[half])).sum())
        best = max(best, int(n[large].sum() + n[half].sum()) + max(0, -(-(int((x * n)[rest].sum()) - room) // capacity)))
    return best


class _Spent(Exception):
    pass


def branch_and_bound(histogram: dict[int, int], capacity: int, bins: int, left: list[int]) -> Plan | None:
    """A plan with at most `bins` bins, or None where there is none; _Spent when left[0] nodes are used up.

    Bins around one length come in order of waste, then of their pieces, so that no set of bins is met twice.
    """
    lengths = sorted(x for x, n in histogram.items() if n)
    counts = [histogram[x] for x in lengths]

    def exact(room: int, top: int) -> Iterator[tuple[int, ...]]:
        """Places of the pieces that fill the room to nought, largest first."""
        total = list(accumulate((x * n for x, n in zip(lengths, counts)), initial=0))
        taken: list[int] = []
        todo = [(room, min(top, bisect_right(lengths, room) - 1))]
        while todo:
            left[0] -= 1
            if left[0] < 0:
                raise _Spent
            free, at = todo.pop()
            if not free:
                yield tuple(taken)
            elif at >= 0 and free <= total[at + 1]:
                if counts[at] > taken.count(at):
                    todo.append((free, at - 1))
                    taken.append(at)
                    todo.append((free - lengths[at], min(at, bisect_right(lengths, free - lengths[at]) - 1)))
                    continue
                todo.append((free, at - 1))
                continue
            # back to the last piece for which the way without it is open
            if todo:
                while taken and todo[-1][0] != room - sum(lengths[i] for i in taken):
                    taken.pop()

    def options(top: int, spare: int, after: tuple | None) -> Iterator[tuple[int, tuple[int, ...], int]]:
        room = capacity - lengths[top]
        for waste in range(after[0] if after else 0, min(spare, room) + 1):
            counts[top] -= 1
            fillings = exact(room - waste, top)
            while True:
                rest = next(fillings, None)
                if rest is None:
                    counts[top] += 1
                    break
                if after and waste == after[0] and rest >= after[1] or any(counts[i] > rest.count(i) for i in range(bisect_right(lengths, waste))):
                    continue  # met before, or dominated
                counts[top] += 1
                used = Counter((top, *rest))
                most = min(counts[i] // n for i, n in used.items())
                for times in range(min(most, spare // waste) if waste else most, 0, -1):
                    yield waste, rest, times
                counts[top] -= 1

    def apply(top: int, rest: tuple[int, ...], times: int) -> None:
        for i in (top, *rest):
            counts[i] -= times

    spare = bins * capacity - sum(x * n for x, n in zip(lengths, counts))
    top = len(lengths) - 1
    if spare < 0 or top < 0:
        return None
    stack: list[list] = [[top, spare, options(top, spare, None), None]]
    while stack:
        top, spare, choices, done = stack[-1]
        if done:
            apply(top, done[1], -done[2])
        stack[-1][3] = done = next(choices, None)
        if done is None:
            stack.pop()
            continue
        waste, rest, times = done
        apply(top, rest, times)
        spare -= waste * times
        below = next((i for i in range(top, -1, -1) if counts[i]), None)
        if below is None:
            return [((lengths[f[0]], *(lengths[i] for i in f[3][1])), f[3][2]) for f in stack]
        stack.append([below, spare, options(below, spare, (waste, rest) if below == top else None), None])
    return None


def make_plan(histogram: dict[int, int], capacity: int = CAPACITY, nodes: int = SEARCH_NODES) -> tuple[Plan, dict]:
    """The plan with the fewest bins found, and what it takes: bins, lower bound, waste, whether no plan has fewer bins."""
    total = sum(x * n for x, n in histogram.items())
    incumbent, searched = best_fit(histogram, capacity), bin_completion(histogram, capacity)
    size = lambda p: sum(n for _, n in p)
    plan = searched if size(searched) < size(incumbent) else incumbent
    bound, left, optimal = lower_bound(histogram, capacity), [nodes], True
    try:
        while size(plan) > bound:
            fewer = branch_and_bound(histogram, capacity, size(plan) - 1, left)
            if fewer is None:
                break
            plan = fewer
    except _Spent:
        optimal = False
    return plan, {"bins": size(plan), "best_fit": size(incumbent), "bin_completion": size(searched), "lower_bound": bound, "optimal": optimal, "waste": size(plan) * capacity - total}


def slots(plan: Plan) -> list[tuple[int, int, int, int, int, int]]:
    """Runs of places by length: (length, first rank, ranks, first sequence, places of it in a bin, first offset)."""
    out, used, sequence = [], {}, 0
    for filling, many in plan:
        at = 0
        for x in dict.fromkeys(filling):
            each = filling.count(x)
            out.append((x, used.get(x, 0), each * many, sequence, each, at))
            used[x] = used.get(x, 0) + each * many
            at += x * each
        sequence += many
    return out


def pieces_of(n: int, capacity: int) -> list[tuple[int, int]]:
    """(start, length) of the pieces of a document of n ids: whole pieces, the first one shorter where n asks for it."""
    first = n % capacity or min(n, capacity)
    return [(0, first)] + [(s, capacity) for s in range(first, n, capacity)]


def cut(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", capacity: int = CAPACITY, end_id: int = END_ID, path: str | None = None) -> DataFrame:
    """One row per piece: k (the id), piece, start, length, ids_crc32. A text of any size is one row here at a time."""

    def rows(keys: list, texts: list) -> dict:
        out: dict[str, list] = {c: [] for c in ("k", "piece", "start", "length", "ids_crc32")}
        for key, ids in zip(keys, encode(texts, end_id, path)):
            raw = memoryview(ids.astype("<u4").tobytes())
            for i, (s, n) in enumerate(pieces_of(len(ids), capacity)):
                for c, v in zip(out, (key, i, s, n, zlib.crc32(raw[4 * s : 4 * (s + n)]))):
                    out[c].append(v)
        return out

    return kernel(docs, rows, f"k {docs.schema[id_col].dataType.simpleString()}, piece int, start long, length long, ids_crc32 long", id_col, text_col, KEEPS)


def pack(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", capacity: int = CAPACITY, end_id: int = END_ID, path: str | None = None) -> DataFrame:
    """One row per piece: id, piece, start, length, ids_crc32, sequence_id, offset.

    A null or empty text is its end id alone. Rows that repeat are packed each for itself, with null ids too. An empty table
    gives no rows. Ranks within a length are counted in buckets of about BUCKET_ROWS pieces, by a hash of the id; only
    counts by length come to the driver, at most capacity of them.
    """
    pieces = stage(cut(docs, id_col, text_col, capacity, end_id, path), "pieces")
    spark = docs.sparkSession
    counts = {r["length"]: r["n"] for r in pieces.groupBy("length").agg(F.count("*").alias("n")).collect()}
    plan, _ = make_plan(counts, capacity)
    runs = slots(plan)
    buckets = max(1, sum(counts.values()) // BUCKET_ROWS)
    salted = pieces.withColumn("bucket", F.pmod(F.xxhash64("k", "piece", "ids_crc32"), F.lit(buckets)))
    before = salted.groupBy("length", "bucket").agg(F.count("*").alias("n")).withColumn("before", F.sum("n").over(Window.partitionBy("length").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)))
    before = before.select("length", "bucket", F.coalesce("before", F.lit(0)).alias("before"))
    local = F.row_number().over(Window.partitionBy("length", "bucket").orderBy("k", "piece", "ids_crc32")) - 1
    ranked = salted.withColumn("local", local).join(before, ["length", "bucket"]).withColumn("rank", F.col("local") + F.col("before"))
    # a run of places is found by the last run that starts at or before the rank, in arrays by length
    # as an Arrow table they reach the executors without Python workers there, which would stay beside those of the kernels
    places = spark.createDataFrame(pa.table(dict(zip(("length", "first", "ranks", "seq", "each", "at"), map(pa.array, zip(*runs or [(1, 0, 0, 0, 1, 0)]))))))
    # runs are few for a length but for the common ones: these are cut in blocks of ranks, so that no array is long
    block = max(1, sum(counts.values()) // 50_000)
    spread = places.select("length", "first", "ranks", "seq", "each", "at", F.explode(F.sequence(F.expr(f"first div {block}"), F.expr(f"(first + greatest(ranks, 1) - 1) div {block}"))).alias("blk"))
    found = ranked.withColumn("blk", F.expr(f"rank div {block}")).join(spread, ["length", "blk"]).where("rank >= first AND rank < first + ranks")
    place = F.col("rank") - F.col("first")
    return found.select(F.col("k").alias(id_col), "piece", "start", "length", "ids_crc32", (F.col("seq") + F.expr("(rank - first) div each")).alias("sequence_id"), (F.col("at") + F.pmod(place, F.col("each")) * F.col("length")).alias("offset"))


def op8_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents"))
