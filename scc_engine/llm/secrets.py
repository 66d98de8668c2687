"""Secrets in texts: fixed patterns, and assignments as source and configuration files have them.

The lexer reads `name = literal`, `name: literal`, `"name": "literal"` and the like into pairs of name and literal,
propagates constants (`a = "..."; password = a + "..."`) and scores each literal by the name it ends up in."""

from __future__ import annotations

import itertools
import math
import re
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame

KINDS = ("assign", "access", "hex", "lexed")

# Fixed patterns of the base scan: group 2 of the first needs 6 characters, the second 20, the third 24.
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
ACCESS = re.compile(r"AKIA[A-Z0-9]{16,}")
HEX = re.compile(r"[0-9a-f]{24,}")

#: Parts of target names that call for secrecy, with a weight.
SENSITIVE = {"password": 3.0, "passwd": 3.0, "passphrase": 3.0, "pwd": 2.5, "secret": 3.0, "token": 2.5, "apikey": 3.0, "credential": 2.5, "auth": 1.5, "private": 1.5, "access": 1.0, "key": 1.0, "signature": 1.0, "salt": 1.0, "cert": 1.0}
#: Values that stand for a secret to be filled in.
PLACEHOLDERS = {"changeme", "password", "passwd", "secret", "token", "example", "placeholder", "undefined", "localhost", "default", "redacted", "required", "optional"}

# One assignment: a name, perhaps quoted or a subscript, an operator, and what follows to the end of the statement.
TARGET = re.compile(r"""(?<![\w.-])["']?([A-Za-z_][\w.-]*+)["']?\]?[ \t]*(?::=|=>|[:=](?!=))[ \t]*(?=["'`A-Za-z0-9+/_$])""", re.A)
# A name whose value is on the next, indented line, which is no assignment itself.
ABOVE = re.compile(r"""(?<![\w.-])["']?([A-Za-z_][\w.-]*+)["']?[ \t]*[:=][ \t]*(?:[|>][+-]?[ \t]*)?\\?\r?\n[ \t]+(?=["'`A-Za-z0-9+/_$])(?!["']?[\w.-]++["']?[ \t]*[:=])""", re.A)
# What may be between a name's colon and its literal: a type and the operator.
TYPE = re.compile(r"""[A-Za-z_][\w.]*(?:[<\[][\w., \t|<>\[\]]*[>\]])?(?:[ \t]*\|[ \t]*[A-Za-z_][\w.]*)*\??[ \t]*=(?![=>])[ \t]*(?=["'`A-Za-z0-9+/_$])""", re.A)
# Elements of XML that hold a value alone, and those that have a name and a value as attributes.
ELEMENT = re.compile(r"""<([A-Za-z_][\w.:-]*+)(?:[ \t][^<>]*)?>[ \t]*([^<>\s][^<>\n]*?)[ \t]*</\1[ \t]*>""", re.A)
ATTRIBUTES = re.compile(r"""\b(?:name|key|id)[ \t]*=[ \t]*["']([\w.-]+)["'][ \t]+value[ \t]*=[ \t]*["']([^"'<>\n]*)["']""", re.A)
# One operand: a quoted literal with escapes, perhaps over several lines or with a prefix, or a bare word.
OPERAND = re.compile(
    r'''(?:[bBrRuUfF]{1,2}(?=["']))?(?:"{3}((?:[^"\\]|\\.|"(?!""))*+)"{3}|'{3}((?:[^'\\]|\\.|'(?!''))*+)'{3}|"((?:[^"\\\n]|\\.)*+)"|'((?:[^'\\\n]|\\.)*+)'|`([^`\\\n]*+)`)|([A-Za-z0-9+/_$][A-Za-z0-9+/_.$-]*+=*)''',
    re.A | re.S,
)
BARE = 6
PLUS = re.compile(r"[ \t]*(?:\+|\.\.|\|\|)[ \t]*")
NAME = re.compile(r"[A-Za-z_]\w*\Z", re.A)
PARTS = re.compile(r"[A-Z]?[a-z]+|[A-Z]+(?![a-z])|\d+", re.A)


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind, end) by the fixed patterns, leftmost and apart from each other within a kind."""
    spans = [(m.start(), 1, m.end()) for m in ACCESS.finditer(text)] if "AKIA" in text else []
    low = text.lower()
    if "passw" in low or "secret" in low or "token" in low or "api" in low:
        spans += [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= 6]
    spans += [(m.start(), 2, m.end()) for m in HEX.finditer(text)]
    return sorted(spans)


def name_score(name: str) -> float:
    """How much a target's name calls for secrecy: the heaviest of its parts, as camel case and separators divide it."""
    flat = re.sub(r"[\W_]", "", name).lower()
    parts = [p.lower() for p in PARTS.findall(name)]
    return max([w for k, w in SENSITIVE.items() if k in parts or (len(k) > 5 and k in flat)], default=0.0)


class Summary:
    """What a value's score needs to know of it: its head, length, characters, blanks and brackets. The summary of values joined is
    made of theirs."""

    __slots__ = ("head", "length", "counts", "blank", "brackets")
    HEAD = 12

    def __init__(self, value: str = ""):
        self.head, self.length, self.counts, self.blank = value[: self.HEAD], len(value), Counter(value), bool(re.search(r"\s", value))
        self.brackets = []  # of braces and of angles: the first, the last, and whether one that opens is closed next
        for opens, closes in ("{}", "<>"):
            found = [c for c in value if c == opens or c == closes] if opens in self.counts or closes in self.counts else []
            self.brackets.append((found[0], found[-1], (opens, closes) in itertools.pairwise(found)) if found else None)

    def copy(self) -> Summary:
        other = Summary.__new__(Summary)
        other.head, other.length, other.counts, other.blank, other.brackets = self.head, self.length, self.counts.copy(), self.blank, list(self.brackets)
        return other

    def add(self, other: Summary) -> None:
        """What follows."""
        if len(self.head) < self.HEAD:
            self.head = (self.head + other.head)[: self.HEAD]
        self.length += other.length
        for c, n in other.counts.items():
            self.counts[c] += n
        self.blank |= other.blank
        for i, (opens, closes) in enumerate(("{}", "<>")):
            a, b = self.brackets[i], other.brackets[i]
            self.brackets[i] = (a[0], b[1], a[2] or b[2] or (a[1] == opens and b[0] == closes)) if a and b else a or b

    def entropy(self) -> float:
        """Shannon entropy in bits a character."""
        return -sum(n / self.length * math.log2(n / self.length) for n in self.counts.values())

    def score(self) -> float:
        """How much the value looks like a secret: entropy, mixed classes of characters, length; 0 for placeholders and prose."""
        if self.length < 8 or len(self.counts) < 5 or self.blank or any(x and x[2] for x in self.brackets):
            return 0.0
        if (self.length < self.HEAD and self.head.lower() in PLACEHOLDERS) or re.match(r"[${<]|https?:", self.head):
            return 0.0
        characters = "".join(self.counts)
        classes = sum(bool(re.search(c, characters)) for c in ("[a-z]", "[A-Z]", "[0-9]", r"[^\w]"))
        if classes == 1:
            return 0.0
        return self.entropy() / 4 + 0.5 * classes + min(self.length, 40) / 40


def literal_score(value: str) -> float:
    return Summary(value).score()


Piece = tuple[int, int, str]


class Value:
    """The literals that an assigned value is made of: pieces, and values of earlier constants (not one alone), which are not copied.
    However often a piece is met on the way, it counts once, where it is met first."""

    __slots__ = ("operands", "first", "last", "known")

    def __init__(self, operands: list[Piece | Value]):
        self.operands, self.known = operands, None
        if len(operands) == 1:
            self.first = self.last = operands[0][0]
        else:
            self.first = min(x.first if isinstance(x, Value) else x[0] for x in operands)
            self.last = max(x.last if isinstance(x, Value) else x[0] for x in operands)

    def pieces(self, done: set[int] | None = None) -> list[Piece]:
        """All of them, but for those of values in `done`, to which all values met are added."""
        seen, found, left = set() if done is None else done, {}, [self]
        while left:
            x = left.pop()
            if not isinstance(x, Value):
                found[x] = None
            elif id(x) not in seen:
                seen.add(id(x))
                left.extend(reversed(x.operands))
        return list(found)

    def _apart(self) -> bool:
        """Whether no piece can be in two operands, as each has a part of the text of its own."""
        reach = sorted((x.first, x.last) if isinstance(x, Value) else (x[0], x[0]) for x in self.operands)
        return all(a[1] < b[0] for a, b in itertools.pairwise(reach))

    def summary(self) -> Summary:
        """Of all pieces joined. Values on the way keep theirs."""
        left = [self]
        while left:
            x = left[-1]
            parts = x.operands if x.known is None and x._apart() else None
            if parts and (todo := [p for p in parts if isinstance(p, Value) and p.known is None]):
                left += todo
                continue
            left.pop()
            if x.known is None:
                parts = x.pieces() if parts is None else parts
                x.known = parts[0].known.copy() if isinstance(parts[0], Value) else Summary(parts[0][2])
                for p in parts[1:]:
                    x.known.add(p.known if isinstance(p, Value) else Summary(p[2]))
        return self.known


def assignments(text: str) -> Iterator[tuple[str, Value]]:
    """(name, value): its pieces are start, end and value of a literal; names of earlier constants stand for their values, and +
    joins them. A bare word that is no known constant is a literal itself."""
    known: dict[str, Value] = {}

    def value_at(at: int) -> Value | None:
        operands: dict[Piece | Value, None] = {}
        while o := OPERAND.match(text, at):
            group = o.lastindex
            value = o[group] if group else ""
            if group == BARE and (earlier := known.get(value.lstrip("$"))):
                operands[earlier] = None
            elif group != BARE or not operands:
                operands[o.start(group or 0), o.end(group or 0), value] = None
            if not (p := PLUS.match(text, o.end())):
                break
            at = p.end()
        parts = list(operands)
        return (parts[0] if len(parts) == 1 and isinstance(parts[0], Value) else Value(parts)) if parts else None

    for m in TARGET.finditer(text):
        starts = [m.end()]
        if m[0].rstrip()[-1] == ":" and (typed := TYPE.match(text, m.end())):
            starts.append(typed.end())  # beside the first, as `a: b=c` may have a type or a value there
        for at in starts:
            if value := value_at(at):
                if NAME.match(m[1]):
                    known[m[1]] = value
                yield m[1], value
    if "\n" in text:
        for m in ABOVE.finditer(text):
            if value := value_at(m.end()):
                yield m[1], value
    if "<" in text:
        for pattern in (ELEMENT, ATTRIBUTES):
            for m in pattern.finditer(text):
                yield m[1], Value([(m.start(2), m.end(2), m[2])])


def lexed_spans(text: str, least: float = 4.5) -> list[tuple[int, int, int]]:
    """(start, kind, end) of the literals that end up in a sensitive name and score at least `least` with it."""
    if "=" not in text and ":" not in text and "</" not in text:
        return []
    found, done, held, names = set(), set(), [], {}
    for name, value in assignments(text):
        if (of_name := names.get(name)) is None:
            of_name = names[name] = name_score(name)
        if of_name and of_name + value.summary().score() >= max(least, of_name + 0.01):
            held.append(value)  # so that its id is not another's later
            found |= {(a, KINDS.index("lexed"), b) for a, b, _ in value.pieces(done) if b > a}
    return sorted(found)


def outside(spans: list[tuple[int, int, int]], base: list[tuple[int, int, int]]) -> list[tuple[int, int, int]]:
    """The spans that aren't within one of base; both come by start."""
    out, at, reach = [], 0, 0
    for span in spans:
        while at < len(base) and base[at][0] <= span[0]:
            reach, at = max(reach, base[at][2]), at + 1
        if span[2] > reach:
            out.append(span)
    return out


def spelled(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in spans)


SCHEMA = "doc_id bigint, n_assign bigint, n_access bigint, n_hex bigint, n_lexed bigint, base_spans string, spans string"


def secret_scan(docs: DataFrame) -> DataFrame:
    """For each document the counts of each kind, base_spans and all spans as kind:start:end in code points, end
    exclusive, by start and then kind, joined by commas.

    A lexed span within a base span is left out, as it tells nothing new. Edge cases: a null or empty text has no
    spans; every row counts for itself, whatever its doc_id; an empty table gives no rows; other columns are ignored.
    """

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                base = base_spans(text or "")
                more = outside(lexed_spans(text or ""), base)
                n = Counter(k for _, k, _ in [*base, *more])
                rows.append((doc_id, n[0], n[1], n[2], n[3], spelled(base), spelled(sorted([*base, *more]))))
            names = [x.split()[0] for x in SCHEMA.split(", ")]
            types = [pa.int64()] * 5 + [pa.string()] * 2
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate(types)], names)

    return docs.select("doc_id", "text").mapInArrow(scan, SCHEMA)


