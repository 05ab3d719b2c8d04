"""Secret scans: three fixed kinds of match, and spans of high entropy in long tokens.

Base kinds, leftmost and non-overlapping each: ``assign`` (a key word, a separator and a value of six characters or
more), ``access`` (AKIA and capitals or digits, 20 or more) and ``hex`` (24 or more of 0-9a-f).
Added kinds: in every run of ``window`` or more characters of one class the Shannon entropy of each window is
kept up to date by the counts of the character that enters and the one that leaves; windows at or above the
class's threshold are joined to spans. The allow-list only holds back added spans, and of a run no more than it names:
the whole stretch, a segment between separators, or the matched characters; what is left is searched on. In addresses plain
parts of host and path are held back, and whole paths of hosts reserved for examples; user-info, queries and random parts are searched.

Defined results: a null text is empty; positions are code points, end exclusive; spans are ordered by start, then kind.
Every row gives a row, repeated ones too; an empty table gives an empty table; other columns are ignored.
"""

from __future__ import annotations

import re
from bisect import bisect_right
from collections.abc import Iterator
from dataclasses import dataclass, field, replace
from math import log2

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from linkveil.llm.arrow import carried, narrow, restored, slices
from linkveil.runtime import ship

# The base patterns.
ASSIGN = re.compile(r"""([Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{24,}")
WORDS = ("password", "passwd", "secret", "token", "apikey", "api_key")
KINDS = ("assign", "access", "hex", "entropy_hex", "entropy_base64")

Span = tuple[str, int, int]


@dataclass(frozen=True)
class CharClass:
    """A class of characters, the window over which entropy is taken and the bits a character it needs."""

    kind: str
    run: str
    window: int
    bits: float


@dataclass(frozen=True)
class EntropyRules:
    """Character classes and the allow-list.

    ``allow_run``: patterns of a whole stretch; ``allow_part``: found in a segment, hold it back; ``allow_match``: hold back what they
    match; ``allow_before``: hold back a run behind them, and are given the ``before`` characters that stand there.
    """

    classes: tuple[CharClass, ...] = (CharClass("entropy_hex", "0-9a-fA-F", 24, 3.0), CharClass("entropy_base64", "A-Za-z0-9+/_=-", 24, 4.0))
    allow_run: tuple[str, ...] = (
        r"^[A-Za-z_-]+$",  # words and names
        r"^\d+$",
        r"^[0-9a-fA-F]{8}-(?:[0-9a-fA-F]{4}-){3}[0-9a-fA-F]{12}$",  # identifiers
    )
    allow_part: tuple[str, ...] = (r"(?i)example|placeholder|dummy|changeme",)
    allow_match: tuple[str, ...] = (r"(?i)0123456789abcdef|abcdefghijklmnop", r"(.)\1{9,}")  # alphabets, one character again and again
    allow_before: tuple[str, ...] = (r"(?i)(?:sha\d{1,4}|md5|commit|integrity|checksum|digest)\W{0,3}$",)
    before: int = 20  # what these can match at most
    compiled: dict = field(default_factory=dict, compare=False, repr=False)


TOKEN = re.compile(r"\S+")
SEGMENT = re.compile(r"[^/_=+-]+")
PART = re.compile(r"[^/]+")
PLAIN = re.compile(r"[A-Z]?[a-z]+|[A-Z]+|\d+")
EXAMPLE_HOST = re.compile(r"(?i)(?:^|\.)example\.(?:com|org|net)(?::\d*)?$")


def plain_part(part: str) -> bool:
    """Whether most characters of a part of a path stand in words or numbers between separators."""
    words = SEGMENT.findall(part)
    return 2 * sum(len(w) for w in words if PLAIN.fullmatch(w)) > sum(map(len, words)) or not words


class Address:
    """The borders of one address: user-info, host and path, and where its query begins."""

    def __init__(self, token: str, start: int, end: int):
        cut = lambda chars, first: min((i for c in chars if (i := token.find(c, first, end)) >= 0), default=end)
        self.query = cut("?#", start)
        path = cut("/", start) if cut("/", start) < self.query else self.query
        at = token.rfind("@", start, path)
        self.host = start if at < 0 else at + 1
        self.path = path
        self.example = bool(EXAMPLE_HOST.search(token[self.host : path]))

    def plain(self, run: str, at: int) -> list[tuple[int, int]]:
        """Stretches of ``run``, which stands at ``at``, that are plain parts of host or path."""
        first, last = max(0, self.host - at), min(len(run), self.query - at)
        if self.example and at + len(run) > self.path:
            return [(first, last)] if first < last else []
        return [m.span() for m in PART.finditer(run, first, max(first, last)) if plain_part(m[0])]


def windows(run: str, width: int, bits: float) -> list[tuple[int, int]]:
    """Joined spans of all windows of ``width`` characters whose entropy is at least ``bits``."""
    cost = [0.0, *(c * log2(c) for c in range(1, width + 1))]
    limit = width * (log2(width) - bits) + 1e-9  # entropy is log2(width) - total / width
    counts: dict[str, int] = {}
    total, found = 0.0, []
    for i, c in enumerate(run):
        n = counts.get(c, 0)
        counts[c] = n + 1
        total += cost[n + 1] - cost[n]
        if i >= width:
            gone = run[i - width]
            n = counts[gone]
            counts[gone] = n - 1
            total += cost[n - 1] - cost[n]
        if i >= width - 1 and total <= limit:
            first = i - width + 1
            if found and first <= found[-1][1]:
                found[-1] = (found[-1][0], i + 1)
            else:
                found.append((first, i + 1))
    return found


def base_spans(text: str) -> list[Span]:
    spans: list[Span] = []
    low = text.lower()
    if any(word in low for word in WORDS):
        spans += [("assign", *m.span()) for m in ASSIGN.finditer(text) if len(m[2]) >= 6]
    if "AKIA" in text:
        spans += [("access", *m.span()) for m in ACCESS.finditer(text) if m.end() - m.start() >= 20]
    spans += [("hex", *m.span()) for m in HEX.finditer(text)] if has_long(text, 24) else []
    return sorted(spans, key=lambda s: (s[1], KINDS.index(s[0])))


def has_long(text: str, width: int) -> bool:
    """Whether any word has ``width`` characters; most texts have none and need no further search."""
    return max(map(len, text.split()), default=0) >= width


def added_spans(text: str, rules: EntropyRules) -> list[Span]:
    if not has_long(text, min(c.window for c in rules.classes)):
        return []
    known = rules.compiled
    if not known:
        known |= {c.kind: re.compile(f"[{c.run}]{{{c.window},}}") for c in rules.classes}
        known |= {name: [re.compile(p) for p in getattr(rules, f"allow_{name}")] for name in ("run", "part", "match", "before")}
    spans: list[Span] = []
    width = min(c.window for c in rules.classes)
    for t in TOKEN.finditer(text):
        token = t[0]
        if len(token) < width:
            continue
        schemes = [m.end() for m in re.finditer("://", token)]
        ends = [*schemes[1:], len(token)]
        addresses: dict[int, Address] = {}
        for kind in rules.classes:
            for m in known[kind.kind].finditer(token):
                start = t.start() + m.start()
                if any(p.search(text[max(0, start - rules.before) : start]) for p in known["before"]):
                    continue
                held = []
                near = bisect_right(schemes, m.start()) - 1
                if near >= 0:
                    if near not in addresses:
                        addresses[near] = Address(token, schemes[near], ends[near])
                    held += addresses[near].plain(m[0], m.start())
                held += [s.span() for s in SEGMENT.finditer(m[0]) if any(p.search(s[0]) for p in known["part"])]
                held += [x.span() for p in known["match"] for x in p.finditer(m[0])]
                at = 0
                for a, b in sorted([*held, (len(m[0]), len(m[0]))]):
                    stretch = m[0][at:a] if a > at else ""
                    lead = len(stretch) - len(stretch.lstrip("/")) if held else 0
                    bare = stretch.strip("/") if held else stretch
                    if len(bare) >= kind.window and not any(p.search(bare) for p in known["run"]):
                        first = start + at + lead
                        spans += [(kind.kind, first + x, first + y) for x, y in windows(bare, kind.window, kind.bits)]
                    at = max(at, b)
    return spans


def find_secrets(text: str | None, rules: EntropyRules) -> tuple[list[Span], list[Span]]:
    """The base spans and all spans of one text, both in order."""
    text = text or ""
    base = base_spans(text)
    return base, sorted(base + added_spans(text, rules), key=lambda s: (s[1], KINDS.index(s[0])))


def redact(text: str, spans: list[Span], mark: str = "[REDACTED]") -> str:
    """``text`` with every maximal stretch of overlapping spans replaced by ``mark``."""
    out, at = [], 0
    for _, a, b in sorted(spans, key=lambda s: (s[1], -s[2])):
        if a >= at:
            out += [text[at:a], mark]
        at = max(at, b)
    return "".join([*out, text[at:]])


def _joined(spans: list[Span]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in spans)


FIELDS = "doc_id long, n_assign long, n_access long, n_hex long, base_spans string, spans string"


def scan_secrets(docs: DataFrame, rules: EntropyRules | None = None) -> DataFrame:
    """For every row: counts of the base kinds, and the base and all spans as text."""
    return _scan(narrow(docs, doc_id="doc_id", text="text"), rules)


def redact_table(docs: DataFrame, rules: EntropyRules | None = None) -> DataFrame:
    """All rows and columns of ``docs``, with every span of the texts replaced; n_chars, if there is one, follows."""
    return restored(_scan(carried(docs), rules), docs, "redacted")


def _scan(rows: DataFrame, rules: EntropyRules | None) -> DataFrame:
    ship(rows.sparkSession)
    rules = rules or EntropyRules()
    rest = [f for f in rows.schema.fields if f.name == "rest"]
    schema = T._parse_datatype_string(FIELDS)
    if rest:
        schema = T.StructType([*schema.fields, T.StructField("redacted", T.StringType()), *rest])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = replace(rules, compiled={})
        for batch in slices(batches):
            n, base_text, all_text, clean = [[], [], []], [], [], []
            for text in batch.column("text").to_pylist():
                base, spans = find_secrets(text, own)
                for kind, out in zip(KINDS, n, strict=False):
                    out.append(sum(s[0] == kind for s in base))
                base_text.append(_joined(base))
                all_text.append(_joined(spans))
                if rest:
                    clean.append(redact(text, spans) if spans else text)
            columns = [batch.column("doc_id"), *(pa.array(x, pa.int64()) for x in n), pa.array(base_text, pa.string()), pa.array(all_text, pa.string())]
            if rest:
                columns += [pa.array(clean, pa.string()), batch.column("rest")]
            yield pa.RecordBatch.from_arrays(columns, schema.names)

    return rows.mapInArrow(run, schema)
