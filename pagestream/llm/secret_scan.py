"""Secret scan: fixed patterns plus an assignment-aware lexer over source and configuration text.

The lexer finds every place where a name is given a value (`=`, `:`, `:=`, `=>`, a macro definition, an XML
attribute or element), reads the value behind it token by token, and yields name-literal pairs. A value
may go on over line breaks inside open brackets, after a joining operator or a backslash; literals that are
joined belong to one value; elements of a list and string arguments of a call are values of the name, the
call itself is none, and arguments of a lookup (`environ`, `getenv`, ...) are names. Unquoted values count
in configuration syntax only: the rest of a line behind its name, or `name=value` without blanks.
Constants are carried to later names in the same text, also through `$NAME`. Every literal is scored by the
sensitivity of the name it reaches and by its own form. Spans count code points, end exclusive.

Defined cases: a null text is empty and has no span; a repeated row is scanned again; an unterminated
quote is plain text; ties are ordered by start and then by kind as listed in KINDS. A value ends where the
next assignment begins, so reading is linear in the text, however deep its brackets.
"""

from __future__ import annotations

import hashlib
import math
import re
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame

from pagestream.llm.common import map_batches, strings_of

KINDS = ("assign", "access", "hex", "named")

# The base patterns and least lengths of the contract.
ASSIGN = re.compile(r"""((?ai:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{16,}")
LEAST_ASSIGN, LEAST_ACCESS = 12, 18

#: Weight of a part of a name; the parts of one name add up, to 1 at most.
SENSITIVE = {
    "password": 1.0, "passwd": 1.0, "passphrase": 1.0, "pwd": 0.9, "secret": 0.9, "token": 0.8, "credential": 0.8,
    "apikey": 1.0, "bearer": 0.7, "private": 0.4, "auth": 0.4, "access": 0.3, "api": 0.3, "authorization": 0.7,
    "client": 0.1, "signing": 0.3, "encryption": 0.4, "key": 0.4, "salt": 0.5, "pass": 0.6, "cookie": 0.3, "session": 0.3,
}
#: Parts that say something about a secret instead of naming one, if they stand last or first.
ABOUT = frozenset("count type name field url uri path file length len size max min limit label hint placeholder regex pattern expiry expires ttl header prefix suffix policy strength n num".split())
#: Values that stand for a secret but are none.
PLACEHOLDER = re.compile(r"(?i)^(?:change_?me|example|dummy|sample|test|todo|none|null|nil|true|false|x+|\*+|<.*>|\$\{.*\}|\{\{.*\}\}|your[_-].*)$")
#: Words joined by marks, which are names of things and no key material.
WORDS = re.compile(r"[A-Za-z]+(?:[_.:/-][A-Za-z]+)+|[a-z]+(?:[A-Z][a-z]+)+")

NAME_PART = re.compile(r"[A-Z]+(?![a-z])|[A-Z]?[a-z]+|[0-9]+")
_STRING = r""""(?:[^"\\\n]|\\.)*+"|'(?:[^'\\\n]|\\.)*+'|`[^`\n]*+`"""
_NAME = r"[A-Za-z_$][\w$]*+(?:(?:\.|->|-)[A-Za-z_$][\w$]*+)*+"
#: Where a name is given a value; group `word` or `text` is the name.
TARGET = re.compile(
    rf"(?<![\w$.])(?<!\w-)(?P<word>{_NAME})(?:\[[\w ]*+\])?[ \t]*+(?P<op>:=|=>|=(?![=~>])|:(?![:=]))"
    rf"|(?P<text>{_STRING})[ \t]*+\]?[ \t]*+(?P<op2>:=|=>|=(?![=~>])|:(?![:=]))"
    rf"|\#[ \t]*+define[ \t]++(?P<macro>{_NAME})(?=[ \t])",
    re.A | re.S,
)
#: A type between a name and its `=`.
ANNOTATION = re.compile(r"[ \t]*[A-Za-z_][\w.\[\]|, ]*=(?![=>])", re.A)
TOKEN = re.compile(
    rf'''(?P<gap>(?:[ \t]|\\\r?\n)++)|(?P<line>\r?\n)|(?P<str>"""(?:[^\\]|\\.)*?"""|(?:{_STRING}))|(?P<id>{_NAME})|(?P<plus>\+|\.\.|\|\|)'''
    r"|(?P<open>[(\[{])|(?P<close>[)\]}])|(?P<comma>,)|(?P<note>\#[^\n]*+|//[^\n]*+)|(?P<other>.)",
    re.A | re.S,
)
#: What follows a name or string that is itself given a value.
GIVEN = re.compile(r"[ \t]*(?::=|=>|=(?![=~])|:(?!:))")
#: A joining operator at the start of the next line.
CONTINUED = re.compile(r"[ \t\r\n]*(?:\+|\.\.|\|\|)[ \t]*[\"'`]")
#: An unquoted value, and what may stand behind it.
BARE = re.compile(r"""[^\s"'`,;#(){}\[\]<>&|=?]++={0,2}+(?=[ \t]*(?:$|[\r\n;#&"'`<,})\]]|--|[A-Za-z_][\w]*=|//))""", re.M)
#: What may stand before the name on a line of configuration.
LINE_HEAD = re.compile(r"[ \t]*+(?:(?:-|export|set|let|ENV|ARG)[ \t]++)?[\"']?$")
LOOKUP = re.compile(r"(?i)env|config|setting|lookup|param|prompt|input|getpass|vault|option|argument|decode$")
REFERENCE = re.compile(r"\$(?:\{([A-Za-z_]\w*)\}|([A-Za-z_]\w*))$|\{([A-Za-z_]\w*)\}$", re.A)
#: Attributes whose value is the name of what the next value attribute holds.
NAMING, HOLDING = frozenset("name key id field variable property".split()), frozenset("value val content default secret".split())
ELEMENT = re.compile(r"<([A-Za-z_][\w.:-]*+)((?:[ \t\r\n][^<>]*+)?)>([^<>]*+)</\1[ \t]*+>", re.A)
ATTRIBUTE = re.compile(r"""(?:name|key|id)[ \t]*=[ \t]*["']([^"'<>]*)["']""", re.I)

Span = tuple[int, int]
Value = tuple[str, list[Span]]


def name_weight(name: str) -> float:
    """How sensitive a target name is, 0 to 1."""
    parts = [p.lower() for p in NAME_PART.findall(name)]
    parts = [p[:-1] if p not in SENSITIVE and p.endswith("s") else p for p in parts]
    joined = "".join(parts)
    weight = min(1.0, sum(SENSITIVE.get(p, 0.0) for p in parts) + (1.0 if "apikey" in joined and "apikey" not in parts else 0.0))
    return 0.3 * weight if parts and (parts[-1] in ABOUT or parts[0] in ABOUT) else weight


def literal_weight(value: str) -> float:
    """How much a literal looks like key material, 0 to 1: length, variety of characters, no blanks."""
    if "PRIVATE KEY-----" in value[:200]:
        return 1.0
    if len(value) < 8 or PLACEHOLDER.match(value) or WORDS.fullmatch(value) or re.search(r"\s", value):
        return 0.0
    n = len(value)
    entropy = -sum(c / n * math.log2(c / n) for c in Counter(value).values())
    classes = sum(bool(re.search(p, value)) for p in ("[a-z]", "[A-Z]", "[0-9]", "[^A-Za-z0-9]"))
    return min(1.0, 0.25 * (entropy >= 2.5) + 0.25 * (entropy >= 3.2) + 0.2 * (classes - 1) + 0.1 * (n >= 16))


def _unquoted(literal: str, at: int) -> tuple[str, Span]:
    """The content of a string token and its span."""
    q = 3 if literal.startswith('"""') and len(literal) >= 6 else 1
    return literal[q:-q], (at + q, at + len(literal) - q)


class _Reader:
    """Reads the value behind an assignment: literals with their spans, constants filled in."""

    def __init__(self, text: str) -> None:
        self.text = text
        self.known: dict[str, Value] = {}
        self.chained: dict[int, list[str]] = {}
        self.head = 0  # start of the line that is read

    def _resolved(self, value: str, span: Span) -> Value:
        """A value, or the constant that it refers to."""
        m = REFERENCE.match(value)
        name = m[1] or m[2] or m[3] if m else value
        return self.known[name] if name in self.known else (value, [span])

    def bare(self, m: re.Match, op: str, at: int) -> Value | None:
        """The unquoted value at `at`, if the assignment is of configuration syntax."""
        text = self.text
        self.head = max(self.head, text.rfind("\n", self.head, m.start()) + 1)
        line = LINE_HEAD.fullmatch(text, self.head, m.start()) is not None
        tight = op == "=" and at == m.end() and m.end("word") == at - 1 and text[at : at + 1] not in (" ", "\t")
        if not line and not tight:
            return None
        while text[at : at + 1] in (" ", "\t"):
            at += 1
        found = BARE.match(text, at)
        if not found:
            return None
        if not tight:
            rest = text[found.end() : found.end() + 200].partition("\n")[0].strip()
            if rest and rest[0] not in "#;" and not rest.startswith("//"):
                return None
        value = found[0].rstrip(".")
        return self._resolved(value, (at, at + len(value)))

    def values(self, at: int, name: str) -> list[Value]:
        """The values from `at` on: one, or one for each element of a list or string argument of a call."""
        text, known = self.text, self.known
        out: list[Value] = []
        value, spans = "", []
        frames: list[str] = []  # open brackets; "?" for those whose content is no value
        want = True  # an operand may follow

        def done() -> None:
            nonlocal value, spans, want
            if spans:
                out.append((value, spans))
            value, spans, want = "", [], True

        while m := TOKEN.match(text, at):
            kind, s = m.lastgroup, m[0]
            start, at = at, m.end()
            if kind == "gap" or kind == "note" and frames:
                continue
            if kind == "line":
                if frames or want and spans or CONTINUED.match(text, start):
                    continue
                break
            if frames and frames[-1] == "?":
                if kind == "open":
                    frames.append("?")
                elif kind == "close":
                    frames.pop()
                elif kind in ("id", "str") and GIVEN.match(text, at):
                    break
                continue
            if kind in ("str", "id") and GIVEN.match(text, at):
                # the next assignment begins; `a = b = "x"` gives the value to both
                if kind == "id" and not out and not spans and not frames:
                    self.chained.setdefault(start, []).append(name)
                break
            if kind == "str":
                v, span = _unquoted(s, start)
                v, found = self._resolved(v, span)
                value, want = value + v, False
                spans = spans + found
            elif kind == "id":
                after = text[at : at + 1]
                if after == "(" or after == "[":
                    done()
                    frames.append("?" if after == "[" or LOOKUP.search(s) else s)
                    at += 1
                elif after in "\"'" and len(s) <= 2 and s.lower().strip("brfu") == "":
                    continue  # the prefix of a string
                elif s in known:
                    value, want = value + known[s][0], False
                    spans = spans + known[s][1]
                elif not frames and not want:
                    break
                else:
                    want = False
            elif kind == "plus":
                want = True
            elif kind == "open":
                frames.append("?" if s == "[" and not want else s)
            elif kind == "close":
                done()
                if not frames:
                    break
                frames.pop()
                want = False
            elif kind == "comma":
                if not frames:
                    break
                done()
            elif not frames:
                break
        done()
        return out

    def pairs(self) -> Iterator[tuple[str, str, list[Span]]]:
        text = self.text
        before: tuple[str, str, int] = ("", "", 0)
        for m in TARGET.finditer(text):
            name = m["word"] or m["macro"] or m["text"][1:-1]
            op = m["op"] or m["op2"] or "="
            at = m.end()
            if op == ":" and (a := ANNOTATION.match(text, at)):
                at = a.end()
            single = m["macro"] is None and self.bare(m, op, at)
            found = [single] if single else self.values(at, name)
            names = [name, *self.chained.pop(m.start(), ())]
            # the value of a `value` attribute or key belongs to the name in the `name` before it
            if found and name.lower() in HOLDING and before[0].lower() in NAMING and m.start() - before[2] <= 200:
                names.append(before[1])
            for value, spans in found:
                spans = [x for x in spans if x[1] > x[0]]
                for n in names:
                    yield n, value, spans
            if len(found) == 1:
                for n in names:
                    self.known[n] = (found[0][0], [x for x in found[0][1] if x[1] > x[0]])
                before = (name, found[0][0], m.end())
        for m in ELEMENT.finditer(text) if "</" in text else ():
            value = m[3].strip()
            at = m.start(3) + len(m[3]) - len(m[3].lstrip())
            if value:
                for name in [m[1], *ATTRIBUTE.findall(m[2])]:
                    yield name, value, [(at, at + len(value))]


def pairs(text: str) -> Iterator[tuple[str, str, list[Span]]]:
    """(name, value, spans of its literals) of every assignment, with constants carried on."""
    return _Reader(text).pairs()


def named_spans(text: str, least: float = 0.5) -> list[Span]:
    """Spans of literals whose name and form together score `least` or more."""
    # without any of these characters nothing is assigned
    if "=" not in text and ":" not in text and "<" not in text and "#" not in text:
        return []
    found = set()
    for name, value, spans in pairs(text):
        if (w := name_weight(name)) and w * literal_weight(value) >= least:
            found.update(spans)
    return sorted(found)


def scan(text: str) -> list[tuple[str, int, int]]:
    """All spans (kind, start, end) of a text by start, then by kind."""
    found = [("assign", m.start(), m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= LEAST_ASSIGN]
    found += [("access", m.start(), m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= LEAST_ACCESS]
    found += [("hex", m.start(), m.end()) for m in HEX.finditer(text)]
    found += [("named", a, b) for a, b in named_spans(text)]
    return sorted(found, key=lambda x: (x[1], KINDS.index(x[0]), x[2]))


def joined(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in spans)


def redact(text: str, spans: list[tuple[str, int, int]], mark: str = "[SECRET]") -> str:
    """The text with every span replaced; overlapping spans become one mark."""
    out, at = [], 0
    for _, a, b in sorted(spans, key=lambda x: (x[1], -x[2])):
        if a >= at:
            out += [text[at:a], mark]
        at = max(at, b)
    return "".join([*out, text[at:]])


SCHEMA = "doc_id long, n_assign long, n_access long, n_hex long, n_named long, base_sha256 string, spans string"
_ARROW = pa.schema([("doc_id", pa.int64()), *((f"n_{k}", pa.int64()) for k in KINDS), ("base_sha256", pa.string()), ("spans", pa.string())])


def scan_documents(docs: DataFrame) -> DataFrame:
    """One row per document with its counts, a digest of the base spans and all spans; a map-only plan."""

    def batch(b: pa.RecordBatch) -> dict:
        out: dict = {n: [] for n in _ARROW.names}
        out["doc_id"] = b.column("doc_id")
        for text in strings_of(b):
            spans = scan(text)
            n = Counter(k for k, _, _ in spans)
            for k in KINDS:
                out[f"n_{k}"].append(n[k])
            out["base_sha256"].append(hashlib.sha256(joined([s for s in spans if s[0] != "named"]).encode()).hexdigest())
            out["spans"].append(joined(spans))
        return out

    return map_batches(docs.selectExpr("cast(doc_id as long) doc_id", "text"), batch, SCHEMA, _ARROW)
