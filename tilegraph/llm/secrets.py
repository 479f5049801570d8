"""Secret scan by assignment-aware lexing.

Three base patterns are matched as stated by their kinds. On top of them every
line that assigns is lexed into (name, value) pairs as in source code (block and
back-quoted strings too), JSON, YAML with block scalars, ini files and XML; names bound to a literal are remembered, so a later assignment
from such a name, or a concatenation of names and literals, carries the literal
on (a constant, propagated in text order). A literal is reported when the name
it is finally bound to scores as sensitive.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

KINDS = ("assign", "access", "hex")
_ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
_ACCESS = re.compile(r"AKIA[A-Z0-9]+")
_HEX = re.compile(r"[0-9a-f]{24,}")

_BLOCKS = r"""\"{3}((?:[^"\\]|\\.|"(?!""))*+)\"{3}|'{3}((?:[^'\\]|\\.|'(?!''))*+)'{3}"""
_LINES = r""""((?:[^"\\\n]|\\.)*+)"|'((?:[^'\\\n]|\\.)*+)'|`((?:[^`\\\n]|\\.)*+)`"""
_PREFIX = r"""(?:[bBfFrRuU]{1,2}(?=["']))?"""
_STRING = _PREFIX + "(?:" + re.sub(r"\((?!\?)", "(?:", f"{_BLOCKS}|{_LINES}") + ")"
_NAME = r"""[A-Za-z_$][\w$.]*+(?:\[["'][^"'\]\n]*+["']\])?"""
_VALUE = rf"""(?:{_STRING}|{_NAME}|[0-9][\w.-]*+)"""
_TYPE = r"""[A-Za-z_&*][\w.&*]*+(?:\[[^\]\n=]*+\]|<[^>\n=]*+>+)?(?:[ \t]*\|[ \t]*[\w.]++)*+\??"""
#: A run of name characters is tried from its start only, so a text is read in one pass however long its names are.
_PAIR = re.compile(
    r"""(?:(?<![\w$.])(?P<base>[A-Za-z_$][\w$.]*+)\[)?(?:(?P<q>["'])|(?<![\w$.-])[\d.-]*+)(?P<name>[A-Za-z_$][\w$.-]*+)(?(q)(?P=q))[ \t]*+(?:\][ \t]*+)?"""
    rf"""(?P<op>\??:[ \t]*(?P<type>{_TYPE})(?:[ \t]+=(?![=>])|=(?=["'`]))|=>|:=|=(?!=)|:(?![:/]))[ \t]*"""
    rf"""(?P<value>(?:\(\s*)++{_VALUE}(?:\s*+(?:\+\s*+)?{_VALUE})*+|{_VALUE}(?:[ \t]*\+[ \t]*{_VALUE})*+)?""",
    re.A | re.S,
)
_TERM = re.compile(rf"""{_PREFIX}(?:{_BLOCKS}|{_LINES})|([A-Za-z_$][\w$.]*+)(?:\[["']([^"'\]\n]*)["']\])?|([0-9][\w.-]*+)""", re.A | re.S)
_NAME_AT, _KEY_AT, _NUMBER_AT = 6, 7, 8
#: What may stand before a name on a line of a configuration file.
_LEAD = re.compile(r"[ \t]*(?:[-*][ \t]+)?(?:(?:export|set|env|arg)[ \t]+)?", re.I)
_COMMENT = re.compile(r"[ \t][#;].*|[ \t]//.*")
_WORD = re.compile(r"""[^\s"'(),\[\]{}<>;&]+(?!\S)""")
#: Values that are code, references, types or empty constants rather than literals.
_CODE = re.compile(
    r"""["'([{|>].*|[A-Za-z_$][\w$.]*[ \t]*[(\[].*|\$\{.*|\$\(.*|\$[A-Za-z_]\w*|\{\{.*|%\w+%|none|null|nil|true|false|undefined|"""
    r"""str|string|int|integer|number|bool|boolean|bytes|object|secretstr""",
    re.I,
)
_REFERENCE = re.compile(r"[a-z_]+(?:\.[a-z_]+)+")
_SENTENCE = re.compile(r"\s*\S+\s.*[.?!]")
#: Parts of target names and their weights.
SENSITIVE = {
    "password": 3, "passwd": 3, "pwd": 2, "passphrase": 3, "secret": 3, "token": 3, "apikey": 3, "credential": 2, "credentials": 2,
    "private": 1, "access": 1, "auth": 1, "key": 1, "bearer": 2, "signature": 1, "client": 1, "api": 1, "session": 1,
}
_PARTS = re.compile(r"[A-Z]+(?![a-z])|[A-Z]?[a-z]+|[0-9]+", re.A)


def name_score(name: str) -> int:
    """Sum of the weights of a name's parts, split at case changes and punctuation."""
    return sum(SENSITIVE.get(p, 0) for p in {x.lower() for x in _PARTS.findall(name)})


class _Bound:
    """What a name holds: literal spans of its own and what other names held."""

    __slots__ = ("spans", "parts", "reported")

    def __init__(self, spans: list[tuple[int, int]], parts: list[_Bound]):
        self.spans, self.parts, self.reported = spans, parts, False

    def reaches(self, least: int) -> bool:
        """Whether the literals have ``least`` characters together."""
        seen, spans, total, todo = set(), set(), 0, [self]
        while todo and total < least:
            at = todo.pop()
            if id(at) not in seen:
                seen.add(id(at))
                total += sum(b - a for a, b in set(at.spans) - spans)
                spans.update(at.spans)
                todo += at.parts
        return total >= least

    def report(self) -> Iterator[tuple[int, int]]:
        """Spans not reported before; each is walked once a text, however names share them."""
        todo = [self]
        while todo:
            at = todo.pop()
            if not at.reported:
                at.reported = True
                yield from at.spans
                todo += at.parts


def _unquoted(text: str, m: re.Match) -> tuple[int, int] | None:
    """Span of an unquoted value as configuration files write it, to the end of the value."""
    if m["op"] not in (":", "=") or m["base"]:
        return None
    start = m.end("op")
    if _LEAD.fullmatch(text, text.rfind("\n", 0, m.start()) + 1, m.start()):
        end = text.find("\n", start)
        value = _COMMENT.sub("", text[start : len(text) if end < 0 else end], count=1).rstrip().rstrip(",;").rstrip()
        if _SENTENCE.fullmatch(value):
            return None
        start += len(value) - len(value.lstrip())
        value = value.lstrip()
    elif m["op"] == "=" and text[m.start() - 1 : m.start()] in ("", " ", "\t", "\n", "\r", "-") and (word := _WORD.match(text, start)):
        value = word[0]
    else:
        return None
    return (start, start + len(value)) if value and not _CODE.fullmatch(value) and not _REFERENCE.fullmatch(value) else None


#: A tag ends before the next bracket, so unclosed ones cost nothing.
_TAG = re.compile(r"<([A-Za-z_][\w.:-]*+)([^<>]*+)>(?:([^<>]++)</([A-Za-z_][\w.:-]*+)\s*>)?")
_ATTRIBUTE = re.compile(r"""([A-Za-z_][\w.:-]*+)\s*+=\s*+(?:"([^"]*+)"|'([^']*+)')""")
#: Attributes that name the value of their element.
_NAMING = ("key", "name", "id", "property")
_SCALAR = re.compile(r"^([ \t]*+)(?:-[ \t]+)?[\"']?([A-Za-z_][\w.-]*+)[\"']?[ \t]*+:[ \t]*+[|>][-+0-9]*+[ \t]*+\n", re.M)


def _tagged(text: str) -> Iterator[tuple[str, int, int]]:
    """(name, start, end) of ``<name>value</name>`` and ``<.. key="name" value="value">``."""
    if "<" not in text:
        return
    for m in _TAG.finditer(text):
        if m[3] is not None and m[4] == m[1]:
            start, end = m.start(3) + len(m[3]) - len(m[3].lstrip()), m.start(3) + len(m[3].rstrip())
            yield m[1], start, max(start, end)
        if "=" in m[2]:
            given = {a[1].lower(): a for a in _ATTRIBUTE.finditer(m[2])}
            named = next((given[n] for n in _NAMING if n in given), None)
            if named is not None and "value" in given:
                v = given["value"]
                a, b = v.span(2 if v[2] is not None else 3)
                yield named[2] if named[2] is not None else named[3], m.start(2) + a, m.start(2) + b


def _block_scalars(text: str, least_score: int) -> Iterator[tuple[str, int, int]]:
    """(name, start, end) of YAML block scalars: the lines indented deeper than their key."""
    for m in _SCALAR.finditer(text) if "|" in text or ">" in text else ():
        if name_score(m[2]) < least_score:
            continue
        at, first, last, deep = m.end(), None, None, len(m[1])
        while at < len(text):
            end = text.find("\n", at)
            end = len(text) if end < 0 else end
            line = text[at:end]
            if line.strip():
                if len(line) - len(line.lstrip(" \t")) <= deep:
                    break
                first = at + len(line) - len(line.lstrip()) if first is None else first
                last = at + len(line.rstrip())
            at = end + 1
        if first is not None:
            yield m[2], first, last


def assigned_literals(text: str, least_score: int = 2, least_length: int = 6) -> list[tuple[str, int, int]]:
    """Spans of literals that end up bound to a sensitive name, as ("literal", start, end).

    An unquoted value is a literal up to its end where the line is that of a
    configuration file (or the value is a word tied to ``=``), no part of it is a
    bound name, and it is neither a sentence nor a call, reference or type.
    """
    bound: dict[str, _Bound] = {}
    found, at = set(), 0
    while m := _PAIR.search(text, at):
        spans, parts, names, quoted = [], [], 0, False
        for t in _TERM.finditer(text, *m.span("value")) if m["value"] else ():
            for g in (1, 2, 3, 4, 5, _NUMBER_AT):
                if t.group(g) is not None:
                    spans.append(t.span(g))
                    quoted |= g < _NAME_AT
            if t.group(_NAME_AT) is not None:
                names += 1
                held = bound.get(t[_NAME_AT] if t[_KEY_AT] is None else f"{t[_NAME_AT]}[{t[_KEY_AT]}")
                parts += [held] if held else []
        at = m.end() if quoted else m.end("op")
        if not quoted and not parts and names < 2 and (raw := _unquoted(text, m)):
            spans = [raw]
        spans = [s for s in dict.fromkeys(spans) if s[1] > s[0]]
        if not spans and not parts:
            continue
        held = parts[0] if len(parts) == 1 and not spans else _Bound(spans, parts)
        bound[f"{m['base']}[{m['name']}" if m["base"] else m["name"]] = held
        if max(name_score(m["name"]), name_score(m["type"] or "")) >= least_score and held.reaches(least_length):
            found.update(("literal", a, b) for a, b in held.report())
    found.update(("literal", a, b) for name, a, b in (*_tagged(text), *_block_scalars(text, least_score)) if name_score(name) >= least_score and b - a >= least_length)
    return sorted(found, key=lambda s: (s[1], s[2]))


def base_spans(text: str) -> list[tuple[str, int, int]]:
    out = [("assign", *m.span()) for m in _ASSIGN.finditer(text) if len(m[2]) >= 6]
    out += [("access", *m.span()) for m in _ACCESS.finditer(text) if len(m[0]) >= 20]
    out += [("hex", *m.span()) for m in _HEX.finditer(text)]
    return out


def _joined(spans: list[tuple[str, int, int]]) -> str:
    rank = {k: i for i, k in enumerate((*KINDS, "literal"))}
    return ",".join(f"{k}:{a}:{b}" for k, a, b in sorted(spans, key=lambda s: (s[1], rank[s[0]], s[2])))


_SCHEMA = pa.schema(
    [("doc_id", pa.int64()), *((f"n_{k}", pa.int64()) for k in KINDS), ("base_sha256", pa.string()), ("spans", pa.string()), ("n_literal", pa.int64())]
)


def _scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows = []
        for i, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            base = base_spans(text) if text else []
            more = assigned_literals(text) if text and ("=" in text or ":" in text or "</" in text) else []
            kinds = [s[0] for s in base]
            rows.append((i, *(kinds.count(k) for k in KINDS), hashlib.sha256(_joined(base).encode()).hexdigest(), _joined(base + more), len(more)))
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(c, type=f.type) for c, f in zip(zip(*rows, strict=True), _SCHEMA, strict=True)], schema=_SCHEMA)


def secret_spans(docs: DataFrame) -> DataFrame:
    """(doc_id, n_assign, n_access, n_hex, base_sha256, spans, n_literal) per row.

    Spans are kind:start:end in code points, end exclusive, by start and kind. A
    null or empty text has no spans; repeated rows are each reported; further
    columns are ignored.
    """
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(
        _scan, "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string, n_literal long"
    )


def masked(text: str, mark: str = "[SECRET]") -> str:
    """``text`` with every found span replaced; overlapping spans become one mark."""
    out, at, end = [], 0, -1
    for _, a, b in sorted(base_spans(text) + assigned_literals(text), key=lambda s: (s[1], s[2])):
        if a >= end:
            out += [text[at:a], mark]
        at = end = max(end, b)
    return "".join(out) + text[at:]


def op10_secret_scan(spark, sf_dir: str) -> DataFrame:
    return secret_spans(spark.read.parquet(f"{sf_dir}/documents.parquet"))
