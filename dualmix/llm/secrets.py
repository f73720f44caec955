"""Secret scans: fixed patterns, and guess costs of values that stand in a credential's place.

Three patterns find the base spans: an assignment to a credential's name, an access key id, a long
run of hexadecimal digits. Beside them the scan takes every value that follows a credential's
name, whatever it is made of, and computes how many guesses an attacker needs at least:
the cheapest way to write it as frequent words, dates, repeats, runs along the
keyboard or the alphabet, and brute-force stretches. Values dearer than ``MIN_BITS`` are
``guess`` spans; placeholders such as "changeme2024" are cheap and are not.

A null text is an empty one, which has no spans. Repeated rows are reported as often as they
come. An empty table gives no rows. Extra columns are ignored, or kept by ``redact``.
"""

from __future__ import annotations

import hashlib
import json
import math
import re
from collections.abc import Iterator
from itertools import accumulate

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dualmix.llm.common import hold, text_slices
from dualmix.llm.tokens import tokenizer_path

KINDS = ["assign", "access", "hex", "guess"]
MIN_BITS = 35.0

# The base patterns.
_NAMES = "password|passwd|secret|token|api_?key"
ASSIGN = re.compile(rf"""({_NAMES})["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.ASCII | re.IGNORECASE)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{32,}")

#: Names before a value that make it a credential, what may follow a name, and what may stand between; Bearer needs a blank only.
_SUFFIX = "keys?|token|secret|password|passphrase|value|hash|code|string|text|base64|b64|hex|prod|production|live|dev|test|staging|old|new|current|default|root|admin|user|db|[0-9]{1,4}"
CONTEXT = re.compile(
    rf"""(?:{_NAMES}|api-key|pwd|passphrase|passcode|credentials?|private[_-]?key|access[_-]?key|client[_-]?secret|auth[_-]?key|bearer)(?:[_\x20-]?(?:{_SUFFIX})){{0,4}}["']?(?:\x20*(?::=|[:=])\x20*|\x20+is\x20+)(?:(?:bearer|basic)\x20+)?(?:"([^"\n]+)"|'([^'\n]+)'|([^\s"',;<>(){{}}]+))|bearer\x20+([A-Za-z0-9._~+/=-]+)""",
    re.ASCII | re.IGNORECASE,
)
_HINTS = ["passw", "secret", "token", "api", "pwd", "passp", "passc", "credential", "private", "access", "auth", "bearer"]

# Common parts of passwords, the most frequent first; the words of the public vocabularies come after them.
COMMON = """password admin welcome login letmein qwerty dragon master monkey shadow sunshine princess football baseball superman batman
iloveyou trustno hello charlie freedom whatever secret token change changeme changeit default test testing example sample dummy demo
user guest root system server service account access public private company office summer winter spring autumn monday friday sunday january
february march april june july august september october november december love king queen angel star hunter soccer hockey tiger summer
pass word key your here insert replace placeholder value string none null true false undefined todo redacted hidden my the app dev prod
staging local internal temp new old""".split()
VOCABULARIES = ["byte_bpe_50k.json", "word_bpe_49k.json"]
_LONGEST = 20
_LEET = str.maketrans("4@301!5$7", "aaeoiisst")
# The rows of a keyboard.
_ROWS = ["`1234567890-=", "qwertyuiop[]\\", "asdfghjkl;'", "zxcvbnm,./"]
_SHIFTED = str.maketrans('~!@#$%^&*()_+{}|:"<>?', "`1234567890-=[]\\;',./")
_PLACE = {c: (x + y / 2, y) for y, row in enumerate(_ROWS) for x, c in enumerate(row)}
_DATE = re.compile(r"(?:(?:19|20)\d\d([-/.]?)(?:0?[1-9]|1[0-2])\1(?:0?[1-9]|[12]\d|3[01])|(?:0?[1-9]|[12]\d|3[01])([-/.]?)(?:0?[1-9]|1[0-2])\2(?:19|20)?\d\d|(?:19|20)\d\d)", re.ASCII)


def ranks() -> dict[str, int]:
    """Words by rank: COMMON, then the vocabularies' words of four letters or more, earlier merges (more frequent words) first."""
    held = hold("secrets")
    if "ranks" not in held:
        found: list[tuple[int, str]] = []
        for name in VOCABULARIES:
            with open(tokenizer_path(name), encoding="utf-8") as f:
                vocab = json.load(f)["model"]["vocab"]
            for piece, i in vocab.items():
                word = piece[1:] if piece[0] == "\u0120" else piece[:-4] if piece.endswith("</w>") else ""
                if 4 <= len(word) <= _LONGEST and word.isascii() and word.isalpha():
                    found.append((i, word.lower()))
        words = dict.fromkeys([*COMMON, *(w for _, w in sorted(found))])
        held["ranks"] = {w: i + 1 for i, w in enumerate(words)}
    return held["ranks"]


def rank(word: str) -> int | None:
    return ranks().get(word)


def _pool(c: str) -> int:
    return 10 if c.isdigit() else 26 if c.isascii() and c.isalpha() else 33 if c.isascii() else 100


def _near(a: str, b: str) -> bool:
    p, q = _PLACE.get(a), _PLACE.get(b)
    return p is not None and q is not None and a != b and abs(p[0] - q[0]) <= 1 and abs(p[1] - q[1]) <= 1


class _Starts:
    """Where segments of one kind may begin in a stretch of text, without starts that no later end can prefer.

    A segment from i to e costs what goes before it and log2((e - i) // period) bits; it has ``least`` characters or more.
    """

    def __init__(self, period: int, least: int):
        self.period, self.turns, self.least = period, least // period, least
        self.kept: list[tuple[float, int]] = []  # costs and starts, both ascending

    def add(self, i: int, bits: float) -> None:
        while self.kept and self.kept[-1][0] >= bits:
            self.kept.pop()
        if all(b + math.log2(1 + -(-(i - k) // self.period) / self.turns) > bits for b, k in self.kept):
            self.kept.append((bits, i))

    def best(self, e: int) -> tuple[float, int]:
        return min(((b + math.log2((e - i) // self.period), i) for b, i in self.kept), default=(math.inf, 0))


def guess_bits(value: str) -> tuple[float, list[tuple[str, int, int]]]:
    """Least cost in bits of guessing ``value``, and the segmentation (kind, start, end) that has it.

    The whole value is priced. Words and dates are short; what is repeated is priced like a value,
    and repeats and runs keep the starts worth keeping, so the time grows with the value's length.
    """
    v, n, known = value, len(value), ranks()
    plain = "".join(c.lower() if len(c.lower()) == 1 else c for c in v)
    low, leet = plain.translate(_SHIFTED), plain.translate(_LEET)
    bits_of = [math.log2(_pool(c)) for c in v]
    total = [0.0, *accumulate(bits_of)]
    edges: list[list[tuple[float, str, int]]] = [[] for _ in range(n + 1)]  # words and dates by end: bits, kind, start
    for i in range(n):
        for j in range(i + 2, min(n, i + _LONGEST) + 1):
            part = plain[i:j]
            at = known.get(part) or known.get(leet[i:j])
            if at:
                upper = sum(c.isupper() for c in v[i:j])
                case = 0 if not upper else 1 if upper == j - i or v[i].isupper() and upper == 1 else upper + 1
                edges[j].append((math.log2(at) + 1 + case + (part not in known), "word", i))
        if m := _DATE.match(v, i):
            edges[m.end()].append((math.log2(365 * 120) if m.end() - i > 4 else math.log2(120), "date", i))
    periods = [_Starts(p, 3 if p == 1 else 2 * p) for p in range(1, 17)]
    since, units = [0] * len(periods), {}
    keys, keys_since, step, turned = _Starts(1, 3), 0, None, [0] * (n + 1)  # turned[x]: turns up to the step to character x
    runs, runs_since = {1: _Starts(1, 3), -1: _Starts(1, 3)}, {1: 0, -1: 0}
    cost = [0.0] + [math.inf] * n
    came: list[tuple[int, str]] = [(0, "")] * (n + 1)
    for e in range(1, n + 1):
        x = e - 1  # the last character
        found = [(cost[x] + bits_of[x], "brute", x)]
        found += [(cost[i] + bits + 1, kind, i) for bits, kind, i in edges[e]]
        for k, starts in enumerate(periods):
            p, i = starts.period, e - starts.least
            if x >= p and v[x] != v[x - p]:
                since[k] = x - p + 1
                starts.kept.clear()
            if i >= since[k]:
                once = v[i : i + p]
                if once not in units:
                    units[once] = min(total[i + p] - total[i], guess_bits(once)[0] if p > 1 else math.inf)
                starts.add(i, cost[i] + units[once])
            if starts.kept:
                bits, i = starts.best(e)
                found.append((bits + 1, "repeat", i))
        i = e - 3
        turned[x] = turned[x - 1]
        if x and _near(low[x - 1], low[x]):
            was, step = step, (_PLACE[low[x]][0] - _PLACE[low[x - 1]][0], _PLACE[low[x]][1] - _PLACE[low[x - 1]][1])
            turned[x] += step != was
        else:
            keys_since, step = x, None
            keys.kept.clear()
        if i >= keys_since:  # the first step of a segment is one turn
            keys.add(i, cost[i] - 2.5 * (turned[i + 1] - 1))
        if keys.kept:
            bits, i = keys.best(e)
            found.append((bits + 2.5 * turned[x] + math.log2(47) + 1, "keys", i))
        for d, starts in runs.items():
            i = e - 3
            if not x or ord(v[x]) - ord(v[x - 1]) != d or not v[x].isalnum():
                runs_since[d] = x
                starts.kept.clear()
            if i >= runs_since[d]:
                starts.add(i, cost[i] + bits_of[i])
            if starts.kept:
                bits, i = starts.best(e)
                found.append((bits + 2, "run", i))
        bits, kind, i = min(found, key=lambda f: f[0])
        cost[e], came[e] = bits, (i, kind)
    parts: list[tuple[str, int, int]] = []
    j = n
    while j:
        i, kind = came[j]
        if parts and kind == "brute" == parts[-1][0]:
            parts[-1] = (kind, i, parts[-1][2])
        else:
            parts.append((kind, i, j))
        j = i
    return cost[n], parts[::-1]


def spans(text: str | None, least: float = MIN_BITS) -> list[tuple[int, int, int]]:
    """Start, index in KINDS, end of all spans, in that order; code points, end exclusive."""
    if not text:
        return []
    out = [(m.start(), 2, m.end()) for m in HEX.finditer(text)]
    if "AKIA" in text:
        out += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= 16]
    low = text.lower()
    if any(h in low for h in _HINTS):
        out += [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= 8]
        for m in CONTEXT.finditer(text):
            k = m.lastindex
            if guess_bits(m[k])[0] >= least:
                out.append((m.start(k), 3, m.end(k)))
    return sorted(out)


def _join(found: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in found)


def scan(docs: DataFrame, least: float = MIN_BITS) -> DataFrame:
    """Per document: spans found by each base pattern, their digest, and all spans."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hold("secrets")
        for batch in batches:
            for part in text_slices(batch):
                found = [spans(x, least) for x in part.column("text").to_pylist()]
                n = [[sum(k == i for _, k, _ in f) for f in found] for i in range(3)]
                base = [hashlib.sha256(_join([s for s in f if s[1] < 3]).encode()).hexdigest() for f in found]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), *(pa.array(x, pa.int64()) for x in n), pa.array(base, pa.string()), pa.array(map(_join, found), pa.string())], names=["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string")


def mask(text: str | None, least: float = MIN_BITS) -> str | None:
    """``text`` with every secret replaced by a mark; an assignment keeps its name."""
    if not text or not (found := spans(text, least)):
        return text
    runs: list[list[int]] = []
    for a, k, b in found:
        if k == 0:
            a = ASSIGN.match(text, a).start(2)
        runs.append([a, b])
    out, at = [], 0
    merged: list[list[int]] = []
    for a, b in sorted(runs):
        if merged and a < merged[-1][1]:
            merged[-1][1] = max(b, merged[-1][1])
        else:
            merged.append([a, b])
    for a, b in merged:
        out += [text[at:a], "[SECRET]"]
        at = b
    return "".join([*out, text[at:]])


def redact(docs: DataFrame, least: float = MIN_BITS) -> DataFrame:
    """``docs`` with secrets masked in ``text`` and, where there is one, ``n_chars`` counted anew."""
    names = docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hold("secrets")
        for batch in batches:
            for part in text_slices(batch):
                was = part.column("text").to_pylist()
                now = [mask(x, least) for x in was]
                given = {"text": pa.array(now, pa.string())}
                if "n_chars" in names:
                    i = names.index("n_chars")
                    given["n_chars"] = pa.array([n if a == b else len(b) for n, a, b in zip(part.column(i).to_pylist(), was, now)], part.schema.field(i).type)
                yield pa.RecordBatch.from_arrays([given.get(c, part.column(c)) for c in names], names=names)

    return docs.mapInArrow(run, docs.schema)
