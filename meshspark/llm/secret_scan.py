"""Secret scan: assignment-aware lexing over whole texts.

A lexer cuts a text into strings, names, flags, operators and line starts. A parser reads name-literal pairs off these tokens: assignments
with or without a type, mapping entries with the path of the braces or indents around them, flags, subscripts, arguments and pairs of arguments,
block scalars and XML elements. Values are expressions: strings that are added or follow each other, calls around strings, and names that
were given a constant before, which is propagated. Literals are scored by the name that they end up under and by their own
spread of characters. Three fixed base patterns are always kept beside it.
"""

from __future__ import annotations

import hashlib
import math
import re
from bisect import bisect_right
from collections import Counter
from itertools import accumulate

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from meshspark.llm.common import kernel, table

# The base patterns of the contract and the least lengths (of the value, of the match, of the match).
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]+")
MIN_ASSIGN, MIN_ACCESS, MIN_HEX = 6, 20, 24
KINDS = ("assign", "access", "hex", "lexed")
# How sensitive a target name's part is.
NAME_WEIGHT = {"password": 3, "passwd": 3, "pwd": 3, "passphrase": 3, "secret": 3, "token": 2, "apikey": 3, "api_key": 3, "credential": 3, "credentials": 3, "auth": 2, "authorization": 2, "private": 2, "signing": 2, "encryption": 2, "access": 1, "key": 1, "bearer": 2, "session": 1, "salt": 1}
#: A literal is reported from this score on: weight of the name plus up to two points for the literal itself.
MIN_SCORE = 4.0

_HEX_RUN = re.compile(r"[0-9a-f]{%d,}" % MIN_HEX)
_ACCESS_RUN = re.compile(r"AKIA[A-Z0-9]{%d,}" % (MIN_ACCESS - 4))
# What begins every sensitive part, and what follows a name that is given something; flags stand alone.
STEMS = tuple(sorted({min((w for w in NAME_WEIGHT if v.startswith(w)), key=len) for v in NAME_WEIGHT}))
_REST = re.compile(r"[\w.\-]*+")
_SIGNED = re.compile(r"""["'`]?[ \t]*+\]?[ \t]*+[:=]|["'`][ \t]*+[,>]|>""")
_FLAG = re.compile(r"(?:--|-d)[\w.\-]{1,128}")
_TOKEN = re.compile(r"""
    (?P<triple>\"\"\"|\'\'\')
  | (?P<str>"(?:[^"\\\n]|\\.)*+"|(?<!\w)'(?:[^'\\\n]|\\.)*+'|`(?:[^`\\\n]|\\.)*+`)
  | (?P<flag>(?<![\w.\-])(?:--|-D)[A-Za-z_][\w.\-]*+)
  | (?P<name>[A-Za-z_][\w]*+(?:[.\-]\w++)*+)
  | (?P<op>:=|=>|==|[:=+,(){}\[\]])
  | (?P<line>\n[ \t]*+)
  | (?P<rest>[^\s"'`:=+,(){}\[\]A-Za-z_\-]++|[^\s])
""", re.X)
_BARE = re.compile(r"[^\s\"'`,;(){}\[\]<>]+")
_REFERENCE = re.compile(r"\$\{?([A-Za-z_][\w.\-]*)\}?|([A-Za-z_][\w.\-]*)")
_ELEMENT = re.compile(r"""<([A-Za-z][\w:.\-]{0,127}+)((?:\s++[\w:.\-]{1,127}+\s*+=\s*+(?:"[^"<\n]*+"|'[^'<\n]*+'))*+)\s*+>\s*+([^<>\s][^<>]*+)</""")
_ATTRIBUTE = re.compile(r"""(?:name|key|id)\s*+=\s*+["']([^"']*)["']""", re.I)
_GIVES = frozenset((":", "=", ":=", "=>"))
# Calls that read a secret from elsewhere, leaf names that stand for the name above them, and schemes before a credential.
READERS = frozenset("get getenv environ input prompt getpass lookup config property getproperty env".split())
LEAVES = frozenset("value val data default text content".split())
SCHEMES = frozenset("bearer basic token".split())
#: A constant of more pieces than this isn't propagated to other names; it is still found under its own.
HELD_PIECES = 64
_PART = re.compile(r"[A-Z]?[a-z]+|[A-Z]+(?![a-z])|\d+")


def base_spans(text: str) -> list[tuple[int, int, str]]:
    """(start, end, kind) of the base patterns, leftmost and non-overlapping per kind, those too short dropped."""
    out = [(m.start(), m.end(), "assign") for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= MIN_ASSIGN] if ":" in text or "=" in text else []
    if "AKIA" in text:
        out += [(m.start(), m.end(), "access") for m in _ACCESS_RUN.finditer(text)]
    out += [(m.start(), m.end(), "hex") for m in _HEX_RUN.finditer(text)]
    return out


def name_weight(name: str) -> int:
    parts = [p.lower() for p in _PART.findall(name)]
    joined = {"".join(parts[i : i + 2]) for i in range(len(parts) - 1)}
    return max((NAME_WEIGHT.get(p, 0) for p in [*parts, *joined]), default=0)


def literal_score(literal: str) -> float:
    """0 to 2 by length and by the spread of characters; literals that are plainly not secret get -9."""
    if len(literal) < 6 or literal.lower() in ("true", "false", "none", "null", "example", "changeme") or literal.startswith(("${", "{{", "<", "http://", "https://")):
        return -9.0
    counts = Counter(literal)
    bits = -sum(c / len(literal) * math.log2(c / len(literal)) for c in counts.values())
    kinds = sum(bool(re.search(p, literal)) for p in ("[a-z]", "[A-Z]", "[0-9]", "[^A-Za-z0-9]"))
    return min(1.0, bits / 4) + (0.5 if kinds > 1 else 0) + (0.5 if len(literal) >= 12 else 0)


Token = tuple[str, int, int]  # kind, start, end; of strings without the quotes
Value = tuple[list[tuple[int, int]], str, bool]  # spans, literal, whether quotes held it


def lex(text: str) -> list[Token]:
    """The tokens of a text in order: str, flag, name, op, line (a line's start with its indent) and rest. Each character is read once."""
    out: list[Token] = []
    at, end = 0, len(text)
    open_triples = {'"""': True, "\'\'\'": True}
    while at < end:
        for m in _TOKEN.finditer(text, at):
            kind, (a, b) = m.lastgroup, m.span()
            if kind == "triple":
                mark = m[0]
                stop = text.find(mark, b) if open_triples[mark] else -1
                if stop >= 0:
                    out.append(("str", b, stop))
                    at = stop + 3
                    break
                open_triples[mark] = False  # no other closes it either
            elif kind == "str":
                out.append((kind, a + 1, b - 1))
            else:
                out.append((kind, a, b))
        else:
            at = end
    return out


class _Parser:
    def __init__(self, text: str):
        self.text, self.tokens = text, lex(text)
        self.held: dict[str, Value] = {}
        self.found: dict[tuple[int, int], None] = {}
        # what is around: (name, indent of its line or -1 for a brace); braces without a name too
        self.path: list[tuple[str, int]] = []
        self.indent = 0

    def op(self, i: int) -> str:
        return self.text[self.tokens[i][1] : self.tokens[i][2]] if i < len(self.tokens) and self.tokens[i][0] == "op" else ""

    def kind(self, i: int) -> str:
        return self.tokens[i][0] if i < len(self.tokens) else ""

    def said(self, i: int) -> str:
        return self.text[self.tokens[i][1] : self.tokens[i][2]]

    def after(self, i: int, place: int) -> int:
        """The first token from i on that starts at the place or later."""
        while i < len(self.tokens) and self.tokens[i][1] < place:
            i += 1
        return i

    def term(self, i: int) -> tuple[Value | None, int]:
        kind = self.kind(i)
        if kind == "str":
            _, a, b = self.tokens[i]
            return ([(a, b)], self.text[a:b], True), i + 1
        if kind == "name" and self.op(i + 1) == "(" and self.tokens[i][2] == self.tokens[i + 1][1]:
            # a call: the strings among its arguments
            reads, pieces, depth, j = re.split(r"[.\-]", self.said(i))[-1].lower() in READERS, [], 0, i + 1
            while j < min(len(self.tokens), i + 64):
                depth += {"(": 1, ")": -1}.get(self.op(j), 0)
                if self.kind(j) == "str":
                    pieces.append(self.tokens[j][1:])
                j += 1
                if not depth:
                    break
            if reads or not pieces or depth:
                return None, i + 1
            return (pieces, "".join(self.text[a:b] for a, b in pieces), True), j
        if kind in ("name", "flag", "rest"):
            ref = _REFERENCE.match(self.text, self.tokens[i][1])
            m = _BARE.match(self.text, self.tokens[i][1])
            if ref and (ref[1] or ref[2]) in self.held and (m is None or m.end() <= ref.end()):
                return self.held[ref[1] or ref[2]], self.after(i, ref.end())
            if m is None:
                return None, i
            word = m[0]
            if word.lower() in SCHEMES:
                more = _BARE.match(self.text, m.end() + 1)
                if more and self.text[m.end()] == " ":
                    return ([more.span()], more[0], False), self.after(i, more.end())
            return ([m.span()], word, False), self.after(i, m.end())
        return None, i

    def expression(self, i: int) -> tuple[Value | None, int]:
        inside = self.op(i) == "("  # brackets around: lines may break in them
        start, i = i, i + inside
        while inside and self.kind(i) == "line":
            i += 1
        first, i = self.term(i)
        if not first:
            return None, start
        parts = [first]
        while True:
            j = i
            while inside and self.kind(j) == "line":
                j += 1
            if self.op(j) == "+":
                j += 1
                while self.kind(j) == "line":
                    j += 1
            elif not (parts[-1][2] and self.kind(j) == "str"):  # strings that follow each other
                break
            more, j = self.term(j)
            if not more:
                break
            parts.append(more)
            i = j
        if len(parts) == 1:
            return first, i
        return ([s for p in parts for s in p[0]], "".join(p[1] for p in parts), any(p[2] for p in parts)), i

    def give(self, name: str, value: Value, path: bool = True) -> None:
        spans, literal, quoted = value
        if not quoted and not re.search(r"\d", literal):
            return
        if len(spans) <= HELD_PIECES:
            self.held[name] = value
        own = name_weight(name)
        above = [n for n, _ in self.path if n] if path else []
        if above and (own or name.lower() in LEAVES):
            own = max(own, name_weight(above[-1]) if name.lower() in LEAVES else name_weight(f"{above[-1]}.{name}"))
        if own and own + literal_score(literal) >= MIN_SCORE:
            self.found |= dict.fromkeys(s for s in spans if s[1] > s[0])

    def block(self, i: int) -> int:
        """The token after a block scalar whose lines begin at token i; its name is the last of the path."""
        name, indent = self.path.pop()
        lines = []
        while self.kind(i) == "line":
            a, b = self.tokens[i][1:]
            stop = self.text.find("\n", b)
            stop = len(self.text) if stop < 0 else stop
            if stop > b:
                if b - a - 1 <= indent:
                    break
                lines.append((b, stop))
            i = self.after(i + 1, stop)
        if lines:
            self.give(name, (lines, "".join(self.text[a:b] for a, b in lines), True))
        return i

    def pair(self, i: int) -> int | None:
        """Read the pair that starts at token i; the token to go on at, None if none starts there."""
        kind = self.kind(i)
        if kind == "flag":
            name, j = self.said(i).removeprefix("--").removeprefix("-D"), i + 1
            if self.op(j) == "=" and self.tokens[j][1] == self.tokens[i][2]:
                j += 1
            elif self.kind(j) not in ("str", "name", "rest"):
                return None
            value, j = self.expression(j)
            if value:
                self.give(name, value, False)
            return i + 1 if not value else j
        if self.op(i) == "[" and self.kind(i + 1) == "str" and self.op(i + 2) == "]" and self.op(i + 3) == "=":
            value, j = self.expression(i + 4)
            if value:
                self.give(self.said(i + 1), value, False)
            return j if value else None
        if self.op(i) == "(" and self.kind(i + 1) == "str" and self.op(i + 2) == "," and self.kind(i + 3) == "str":
            value, j = self.expression(i + 3)
            if value and self.op(j) == ")":
                self.give(self.said(i + 1), value, False)
                return j
            return None
        if kind not in ("name", "str"):
            return None
        name, sign, j = self.said(i), self.op(i + 1), i + 2
        if sign not in _GIVES or kind == "str" and sign == "=" or len(name) > 128:
            return None
        if sign == ":" and (self.kind(j) == "name" or self.kind(j) == "rest" and self.kind(j + 1) == "name"):  # a type before the sign
            k = j + 1 + (self.kind(j) == "rest")
            if self.op(k) == "[":
                while k < min(len(self.tokens), j + 32) and self.op(k) != "]":
                    k += 1
                k += 1
            if self.op(k) == "=":
                j = k + 1
        if self.op(j) in ("{", "["):
            self.path.append((name, -1))
            return j + 1
        if sign == ":" and self.kind(j) == "line":
            self.path.append((name, self.indent))
            return j
        if sign == ":" and self.kind(j) == "rest" and self.said(j) in ("|", ">", "|-", ">-", "|+", ">+") and self.kind(j + 1) == "line":
            self.path.append((name, self.indent))
            return self.block(j + 1)
        if self.kind(j) == "rest" and self.said(j) == "|" and self.kind(j + 1) == "rest" and self.kind(j + 2) == "line":
            self.path.append((name, self.indent))
            return self.block(j + 2)
        value, j = self.expression(j)
        if value:
            self.give(name, value)
            return j
        return i + 2

    def run(self) -> list[tuple[int, int, str]]:
        i = 0
        while i < len(self.tokens):
            j = self.pair(i)
            if j is not None:
                i = max(j, i + 1)
                continue
            kind, a, b = self.tokens[i]
            if kind == "line":
                if self.kind(i + 1) != "line":  # blank lines end nothing
                    self.indent = b - a - 1
                    while self.path and self.path[-1][1] >= self.indent:
                        self.path.pop()
            elif kind == "op":
                if self.text[a] == "{":
                    self.path.append(("", -1))
                elif self.text[a] in "}]":
                    while self.path and self.path[-1][1] >= 0:
                        self.path.pop()
                    if self.path and (self.text[a] == "}" or self.path[-1][0]):
                        self.path.pop()
            i += 1
        return [(a, b, "lexed") for a, b in self.found]


def element_spans(text: str) -> list[tuple[int, int, str]]:
    """Literals between an XML element's tags, by the name, key or id that it has, or by its tag."""
    out = []
    for m in _ELEMENT.finditer(text):
        named = _ATTRIBUTE.search(m[2])
        weight = name_weight(named[1] if named else m[1])
        literal = m[3].rstrip()
        if weight and weight + literal_score(literal) >= MIN_SCORE and not re.search(r"\s", literal):
            out.append((m.start(3), m.start(3) + len(literal), "lexed"))
    return out


def has_target(text: str) -> bool:
    """Whether a sensitive name stands before a sign, or in a flag: without one the lexer finds nothing."""
    low = text.lower()
    for stem in STEMS:
        at = low.find(stem)
        while at >= 0:
            at = _REST.match(low, at).end()
            if _SIGNED.match(low, at):
                return True
            at = low.find(stem, at)
    return ("--" in low or "-d" in low) and any(stem in m[0] for m in _FLAG.finditer(low) for stem in STEMS)


def lexed_spans(text: str) -> list[tuple[int, int, str]]:
    """(start, end, 'lexed') of literals that a sensitive name is given, at once or through names that hold them."""
    if not has_target(text):
        return []
    found = _Parser(text).run()
    if "</" in text:
        found += element_spans(text)
    return list(dict.fromkeys(found))


def all_spans(text: str) -> tuple[list, list]:
    """(base spans, all spans) by start; lexed ones that a base span holds are left out."""
    order = lambda s: (s[0], KINDS.index(s[2]))
    base = sorted(base_spans(text), key=order)
    starts, upto = [s[0] for s in base], list(accumulate((s[1] for s in base), max))
    more = []
    for s in lexed_spans(text):
        i = bisect_right(starts, s[0])
        if not i or upto[i - 1] < s[1]:
            more.append(s)
    return base, sorted(base + more, key=order)


def joined(spans: list) -> str:
    return ",".join(f"{k}:{a}:{b}" for a, b, k in spans)


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: id, counts of base spans, digest of base spans, all spans, and number of lexed ones.

    Spans are kind:start:end in code points, end exclusive. Null texts count as empty; an empty text has no spans, its
    digest is that of the empty string. Ids may be null or repeat: every row is scanned for itself.
    """

    def rows(keys: list, texts: list) -> dict:
        out: dict[str, list] = {k: [] for k in ("k", "n_assign", "n_access", "n_hex", "base_sha256", "spans", "n_lexed")}
        for key, text in zip(keys, texts):
            base, every = all_spans(text or "")
            n = Counter(s[2] for s in every)
            for c, v in zip(out, (key, n["assign"], n["access"], n["hex"], hashlib.sha256(joined(base).encode()).hexdigest(), joined(every), n["lexed"])):
                out[c].append(v)
        return out

    return kernel(docs, rows, f"k {docs.schema[id_col].dataType.simpleString()}, n_assign long, n_access long, n_hex long, base_sha256 string, spans string, n_lexed long", id_col, text_col).withColumnRenamed("k", id_col)


def redact(text: str) -> str:
    """The text with every span replaced by a mark of its kind; overlapping spans become one."""
    _, spans = all_spans(text)
    out, at = [], 0
    for a, b, kind in spans:
        if b <= at:
            continue
        out += [text[at : max(a, at)]] + ([f"<{kind}-secret>"] if a >= at else [])
        at = b
    return "".join(out) + text[at:] if spans else text


def redact_documents(docs: DataFrame, text_col: str = "text", size_col: str = "n_chars") -> DataFrame:
    """docs with the secrets of text_col taken out; all rows and columns stay, null texts stay null.

    A column size_col, if there is one, gets the number of code points of texts that changed.
    """
    want = docs.schema

    def run(batches):
        import pyarrow as pa

        from meshspark.llm.common import cuts_of
        from meshspark.llm.memory import give_back, keep_only

        keep_only()
        for batch in batches:
            at = batch.schema.get_field_index(text_col)
            n = batch.schema.get_field_index(size_col)
            for part in cuts_of(batch, at):
                old = part.column(at).to_pylist()
                texts = [None if t is None else redact(t) for t in old]
                part = part.set_column(at, part.schema.field(at), pa.array(texts, type=part.schema.field(at).type))
                if n >= 0:
                    sizes = [len(t) if t != o else s for t, o, s in zip(texts, old, part.column(n).to_pylist())]
                    part = part.set_column(n, part.schema.field(n), pa.array(sizes, type=part.schema.field(n).type))
                yield part
            give_back()

    return docs.mapInArrow(run, want)


def op2_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(table(spark, sf_dir, "documents"))
