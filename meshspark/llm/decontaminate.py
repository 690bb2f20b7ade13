"""Benchmark decontamination by template canonicalisation.

Words become tokens: literals (lower-cased, outer punctuation off) or typed slots for numbers, names (capitalised words inside a
sentence) and units after numbers. Windows of WINDOW tokens of benchmark items and of documents meet in a join on a hash, read token
by token and with runs of names as one name. The windows of an item in a document are chained in order, over all shifts; the value
that most windows give to a value of the item is its own, and windows with another one count for nothing. So questions
with other numbers or names, and with words put in between, are caught too.
"""

from __future__ import annotations

import heapq
import re
from bisect import bisect_right
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from meshspark.llm.common import cuts_of, table
from meshspark.llm.jaccard_join import mix
from meshspark.llm.memory import Batch, ByteMemory, give_back, grown, keep_only, kept
from meshspark.llm.tokens import odd_space

WINDOW = 8
#: An item is leaked if this share of its tokens is covered, or a passage of this many tokens.
MIN_SHARE, MIN_RUN = 0.5, 25
#: Bits of each of the two bitmaps, of benchmark tokens and windows, that documents are screened with: a fixed size, whatever the benchmark.
BITMAP_BITS = 1 << 23
#: Words whose token a process remembers, about.
MEMORY = 300_000
# Words taken as units after a number.
UNITS = frozenset("km m cm mm kg g mg l ml s ms h min hour hours minute minutes second seconds day days week weeks month months year years mile miles foot feet inch inches pound pounds ounce ounces dollar dollars euro euros cent cents percent degree degrees meter meters metre metres kilometer kilometers litre litres liter liters gram grams kilogram kilograms".split())
NUMBER, NAME, UNIT = 1, 2, 3  # slots, as token numbers

_NUMBER = re.compile(r"[+\-]?[$€£]?\d[\d.,:/]*(?:%|[a-z]{1,2})?")
_SPREAD = np.uint64(0x9E3779B97F4A7C15)
_EDGE = "".join(map(chr, range(33, 48))) + ":;<=>?@[\\]^_`{|}~“”‘’«»…–—¿¡"
def token_of(word: str) -> tuple[int, bool, bool, bool]:
    """(token, capitalised, ends a sentence, may be a unit); token 0: punctuation alone."""
    core = word.strip(_EDGE)
    ends = word.rstrip("\"')]”’»")[-1:] in (".", "!", "?", ":")
    if not core:
        return 0, False, ends, False
    low = core.lower()
    if _NUMBER.fullmatch(low):
        return NUMBER, False, ends, False
    return xxhash.xxh3_64_intdigest(low) >> 1 | 4, core[0].isupper() and not core.isupper(), ends, low in UNITS


class Words:
    """Token, capitalised, ends a sentence and may be a unit, of every word met so far."""

    def __init__(self):
        self.token, self.marks, self.count = np.zeros(1 << 12, np.int64), np.zeros((1 << 12, 3), bool), 0
        self.memory = ByteMemory(MEMORY, self._learn, self._keep)

    def _store(self, token: np.ndarray, marks: np.ndarray) -> None:
        after = self.count + len(token)
        self.token, self.marks = grown(self.token, after), grown(self.marks, after)
        self.token[self.count : after], self.marks[self.count : after] = token, marks
        self.count = after

    def _learn(self, words: list[bytes]) -> None:
        got = [token_of(w.decode()) for w in words]
        self._store(np.array([g[0] for g in got], np.int64), np.array([g[1:] for g in got], bool).reshape(-1, 3))

    def _keep(self, places: np.ndarray) -> None:
        token, marks = self.token[places], self.marks[places]
        self.token, self.marks, self.count = np.zeros(1 << 12, np.int64), np.zeros((1 << 12, 3), bool), 0
        self._store(token, marks)


#: Name under which a process keeps its words.
KEEPS = "words"
_BLANK = np.zeros(256, bool)
_BLANK[[9, 10, 11, 12, 13, 28, 29, 30, 31, 32]] = True


class Canonical:
    """The tokens of texts in a row, slots and literals, punctuation left out; owner is the text of each."""

    def __init__(self, texts: list[str]):
        known = kept(KEEPS, Words)
        self.batch = b = Batch(texts)
        blank = _BLANK[b.raw]
        other = np.unique(b.text_at(np.flatnonzero(odd_space(b) & ~blank)))
        if len(other):  # white space of other scripts, if it is some
            texts = list(texts)
            for i in other.tolist():
                texts[i] = " ".join(texts[i].split())
            self.batch = b = Batch(texts)
            blank = _BLANK[b.raw]
        before = np.append(True, blank[:-1]) if b.total else blank
        before[b.firsts[b.sizes > 0]] = True
        starts = np.flatnonzero(~blank & before)
        after = np.append(blank[1:], True) if b.total else blank
        after[b.ends[b.sizes > 0] - 1] = True
        lengths = np.flatnonzero(~blank & after) + 1 - starts
        place = known.memory.places(b, starts, lengths)
        token, (capital, ends, unit) = known.token[place], known.marks[place].T
        at = np.flatnonzero(token)
        token, capital, ends, unit = token[at], capital[at], ends[at], unit[at]
        self.starts, self.lengths, self.owner = starts[at], lengths[at], b.text_at(starts[at])
        if len(at):
            alone = np.append(True, self.owner[1:] != self.owner[:-1])
            begins = alone | np.append(True, ends[:-1])
            token[unit & ~alone & np.append(False, token[:-1] == NUMBER)] = UNIT
            token[capital & ~begins & (token > UNIT)] = NAME
        self.token = token
        #: First token of each text, and the number of all.
        self.bounds = np.searchsorted(self.owner, np.arange(len(texts) + 1))

    def value(self, start: int, stop: int) -> str:
        """What the tokens of an element say."""
        return " ".join(self.batch.data[a : a + n].decode().strip(_EDGE).lower() for a, n in zip(self.starts[start:stop].tolist(), self.lengths[start:stop].tolist()))

    def joined_names(self) -> np.ndarray:
        """Which tokens begin an element where runs of names are one."""
        first = np.ones(len(self.token), bool)
        first[1:] = (self.token[1:] != NAME) | (self.token[:-1] != NAME) | (self.owner[1:] != self.owner[:-1])
        return first


@dataclass
class Screen:
    """Bitmaps of the literals and of the windows of all items, and the widths below WINDOW that occur."""

    tokens: np.ndarray
    windows: np.ndarray
    widths: tuple[int, ...]


def _on(bits: np.ndarray, number: np.ndarray) -> np.ndarray:
    at = number % BITMAP_BITS
    return ((bits[at >> 3] >> (at & 7)) & 1).astype(bool)


Window = tuple[int, int, list[int], list[str]]  # text, hash, ends of elements, slot values


def windows(texts: list[str | None], screen: Screen | None = None) -> tuple[list[Window], list[int]]:
    """The windows of every text, and its number of tokens.

    A window is WINDOW elements, or all where there are fewer; its ends are its first token and the token after each element. Elements
    are tokens, and once more with runs of names as one, in the windows that hold a run. A shorter window without a
    literal is its values, not its slots. With a screen, windows of the widths in it are read as well, and those
    whose bits aren't set are left out: of a literal, then of the window.
    """
    c = Canonical([t or "" for t in texts])
    n = np.diff(c.bounds)
    out: list[Window] = []
    first = c.joined_names()
    for joined in (False, True)[: 1 + (not first.all())]:
        edges = np.flatnonzero(first) if joined else np.arange(len(first))
        kinds, owner = c.token[edges], c.owner[edges]
        stops = np.append(edges[1:], len(first))
        runs = np.append(0, np.cumsum(stops - edges > 1))
        good = np.append(0, np.cumsum((kinds <= UNIT) | _on(screen.tokens, kinds))) if screen else np.arange(len(kinds) + 1)
        m = np.diff(np.searchsorted(owner, np.arange(len(texts) + 1)))  # elements of each text
        for width in (*screen.widths, WINDOW) if screen else range(1, WINDOW + 1):
            if len(kinds) < width:
                continue
            take = (good[width:] - good[:-width] == width) & (owner[width - 1 :] == owner[: len(owner) - width + 1])
            if not screen and width < WINDOW:
                take &= m[owner[: len(take)]] == width
            if joined:
                take &= runs[width:] > runs[:-width]
            at = np.flatnonzero(take)
            part = kinds[at[:, None] + np.arange(width)]
            code = np.full(len(at), width, np.uint64)
            with np.errstate(over="ignore"):
                for i in range(width):
                    code = mix(code * _SPREAD + part[:, i].astype(np.uint64))
            slots = part <= UNIT
            bare = slots.all(axis=1) & (width < WINDOW)
            values: dict[int, list[str]] = {}

            def said(i: int) -> list[str]:
                e = at[i] + np.flatnonzero(slots[i])  # noqa: B023
                return [c.value(x, y) for x, y in zip(edges[e].tolist(), stops[e].tolist())]  # noqa: B023

            for i in np.flatnonzero(bare).tolist():
                values[i] = said(i)
                code[i] = xxhash.xxh3_64_intdigest(" ".join(values[i]).encode("utf-8", "surrogatepass"), width)
            code = code.view(np.int64)
            for i in (np.flatnonzero(_on(screen.windows, code)) if screen else np.arange(len(at))).tolist():
                s, t = at[i], int(owner[at[i]])
                ends = np.append(edges[s : s + width], stops[s + width - 1]) - c.bounds[t]
                out.append((t, int(code[i]), ends.tolist(), values[i] if i in values else said(i)))
    return out, n.tolist()


def _explode(df: DataFrame, id_col: str, text_col: str, screen: Screen | None) -> DataFrame:
    kind = df.schema[id_col].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keep_only(KEEPS)
        for batch in batches:
            for part in cuts_of(batch, 1):
                found, n = windows(part.column(1).to_pylist(), screen)
                text = [w[0] for w in found]
                yield pa.RecordBatch.from_arrays([part.column(0).take(pa.array(text, pa.int64())), pa.array([w[1] for w in found], pa.int64()), pa.array([w[2] for w in found], pa.list_(pa.int32())), pa.array([w[3] for w in found], pa.list_(pa.string())), pa.array([n[t] for t in text], pa.int64())], names=["k", "h", "ends", "slots", "n"])
            give_back()

    return df.select(F.col(id_col).alias("k"), F.col(text_col).cast("string").alias("t")).where("t IS NOT NULL").mapInArrow(run, f"k {kind}, h long, ends array<int>, slots array<string>, n long")


Met = tuple[tuple[int, ...], tuple[int, ...], tuple[tuple[str, str], ...]]  # ends in the item, in the document, (value of the item, of the document)


def chain(met: list[Met]) -> tuple[int, list[Met]]:
    """The most tokens of the item that elements of the windows cover in order in both texts, and the windows of these elements."""
    of: dict[tuple[int, int, int, int], Met] = {}
    for m in met:
        for i in range(len(m[0]) - 1):
            of.setdefault((m[1][i], m[1][i + 1], m[0][i], m[0][i + 1]), m)
    todo = sorted(of)
    # staircase of chains that end before the element at hand in the document: ends in the item rise, and so do tokens covered
    ends, best, last = [0], [0], [None]
    waiting: list[tuple[int, int, int, tuple]] = []  # end in the document, end in the item, covered, element
    before: dict[tuple, tuple | None] = {}
    for e in todo:
        while waiting and waiting[0][0] <= e[0]:
            _, end, covered, element = heapq.heappop(waiting)
            i = bisect_right(ends, end)
            if best[i - 1] >= covered:
                continue
            j = i
            while j < len(ends) and best[j] <= covered:
                j += 1
            i -= ends[i - 1] == end
            ends[i:j], best[i:j], last[i:j] = [end], [covered], [element]
        i = bisect_right(ends, e[2]) - 1
        before[e] = last[i]
        heapq.heappush(waiting, (e[1], e[3], best[i] + e[3] - e[2], e))
    top = max(waiting, key=lambda w: w[2], default=(0, 0, 0, None))
    covered, e = (top[2], top[3]) if top[2] >= best[-1] else (best[-1], last[-1])
    used: dict[int, Met] = {}
    while e is not None:
        used[id(of[e])] = of[e]
        e = before[e]
    return covered, list(used.values())


def alignment(met: list[Met]) -> tuple[int, bool]:
    """(tokens of the item covered, whether all slots have the same values) by the best chain of windows filled consistently.

    The slots of one chain are held together: of the values that its windows give to a value of the item the one in most windows
    is right, the same value first among equals, and windows with another one are void. While a chain of the windows not yet
    tried could cover more, as where a document has an item twice with other values, it is tried too.
    """
    met, found = list(dict.fromkeys(met)), (0, False)
    while met:
        upto, used = chain(met)
        if upto <= found[0]:
            break
        lanes = {u[1][0] - u[0][0] for u in used}
        low, high = min(u[1][0] for u in used), max(u[1][-1] for u in used)
        tried = [m for m in met if m[1][0] - m[0][0] in lanes and low <= m[1][0] and m[1][-1] <= high]
        votes: dict[str, Counter] = {}
        for m in tried:
            for a, b in set(m[2]):
                votes.setdefault(a, Counter())[b] += 1
        right = {a: max(c, key=lambda b: (c[b], a == b)) for a, c in votes.items()}
        fair = [m for m in tried if all(right[a] == b for a, b in m[2])]
        covered = upto if len(fair) == len(tried) else chain(fair)[0]
        found = max(found, (covered, all(a == b for m in tried for a, b in m[2])))
        gone = set(map(id, tried))
        met = [m for m in met if id(m) not in gone]
    return found


def benchmark_screen(bench: DataFrame, text_col: str) -> Screen:
    """The screen of all items: two bitmaps of BITMAP_BITS / 8 bytes, gathered as their set bytes, and widths below WINDOW."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits, short = np.zeros((2, BITMAP_BITS // 8), np.uint8), set()
        for batch in batches:
            for part in cuts_of(batch, 0):
                texts = [t or "" for t in part.column(0).to_pylist()]
                c = Canonical(texts)
                found, _ = windows(texts)
                short |= {len(w[2]) - 1 for w in found if len(w[2]) <= WINDOW}
                for kind, numbers in enumerate((c.token, np.array([w[1] for w in found], np.int64))):
                    bit = np.unique(numbers % BITMAP_BITS)
                    np.bitwise_or.at(bits[kind], bit >> 3, (1 << (bit & 7)).astype(np.uint8))
        kind, at = np.nonzero(bits)
        rows = [(kind, at, bits[kind, at]), (np.full(len(short), 2), np.array(sorted(short), int), np.ones(len(short)))]  # kind 2: a width
        yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x).astype(t)) for x, t in zip(zip(*rows), (np.int32, np.int64, np.int32))], names=["kind", "at", "x"])

    out, widths = np.zeros((2, BITMAP_BITS // 8), np.uint8), []
    for r in bench.select(F.col(text_col).cast("string").alias("t")).mapInArrow(run, "kind int, at long, x int").groupBy("kind", "at").agg(F.bit_or("x").alias("x")).collect():
        if r["kind"] == 2:
            widths.append(r["at"])
        else:
            out[r["kind"], r["at"]] = r["x"]
    return Screen(out[0], out[1], tuple(sorted(widths)))


def leaks(docs: DataFrame, bench: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", min_share: float = MIN_SHARE, min_run: int = MIN_RUN) -> DataFrame:
    """One row per leaked (document, item): doc, item, covered (tokens of the item), item_tokens, share, exact (same slot values).

    Covered tokens are united over all shifts of an item in a document, in order. Null and empty texts leak nothing; an item
    without words is never found; items of fewer than WINDOW words are one window, found anywhere in a document where the whole
    of it is; if they are slots alone, with their own values only. Rows that repeat an id count as one document. Documents whose id is null are not reported.
    """
    screen = benchmark_screen(bench, item_text_col)
    of_items = _explode(bench, item_col, item_text_col, None).select(F.col("k").alias("item"), "h", F.col("ends").alias("item_ends"), F.col("slots").alias("item_slots"), F.col("n").alias("item_tokens"))
    of_docs = _explode(docs.where(F.col(id_col).isNotNull()), id_col, text_col, screen).select(F.col("k").alias("doc"), "h", "ends", "slots")
    # one row per document, window and place; the items' side has a row per window of the benchmark
    met = of_docs.join(of_items, "h").groupBy("doc", "item").agg(F.max("item_tokens").alias("item_tokens"), F.collect_list(F.struct("item_ends", "ends", "item_slots", "slots")).alias("met"))
    kinds = [f"{c} {met.schema[c].dataType.simpleString()}" for c in ("doc", "item")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                row = batch.slice(i, 1)
                rows = [(tuple(m["item_ends"]), tuple(m["ends"]), tuple(zip(m["item_slots"], m["slots"]))) for m in row.column(3)[0].as_py()]
                covered, exact = alignment(rows)
                yield pa.RecordBatch.from_arrays([row.column(0), row.column(1), pa.array([covered], pa.int64()), row.column(2), pa.array([exact])], names=["doc", "item", "covered", "item_tokens", "exact"])

    found = met.mapInArrow(run, f"{', '.join(kinds)}, covered long, item_tokens long, exact boolean")
    return found.withColumn("share", F.col("covered") / F.col("item_tokens")).where((F.col("share") >= min_share) | (F.col("covered") >= min_run))


def drop_leaked(docs: DataFrame, bench: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of docs that hold no item of the benchmark, with all their columns; rows without an id stay.

    Rows that repeat an id stay or go together, a null or empty text stays; without documents or items there is nothing to drop.
    """
    found = leaks(docs, bench, id_col, text_col).select(F.col("doc").alias("__leaked")).distinct()
    return docs.join(found, docs[id_col] == F.col("__leaked"), "left_anti")


def op10_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row per leaked document: doc_id, its items, the largest share, and whether all found are word for word."""
    found = leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return found.groupBy(F.col("doc").alias("doc_id")).agg(F.count("*").alias("n_items"), F.array_sort(F.collect_set("item")).alias("items"), F.round(F.max("share"), 6).alias("share"), F.min("exact").alias("exact"))
