"""Secret scan: fixed patterns, and passwords judged by the number of guesses they would take.

The guess count of a value that stands in a credential context is the least over all ways to cut the value into
known words, dates, repeats, keyboard walks and brute-force spans (dynamic programming over positions, cost in
log10 guesses). Known words are the fixed ones, whole words of the public byte-level vocabulary by rank, and the words
of the corpus by the number of documents that hold them outside of credential values (two documents at least; at most the
`HEAD` most frequent ones, by a bound on their number, go to the driver and the executors). Any name that ends in a key word opens a context (DB_PASSWORD, dbPassword,
my-token). Values that take more than `min_log10` guesses are reported; guessable ones ("password123") are not.
Time and memory are linear in the length of a value.

Edge cases: a null or empty text has no span; repeated rows give repeated results; an empty table gives an empty
result; other columns of the input are ignored. Positions are code points, ends exclusive.
"""

from __future__ import annotations

import hashlib
import math
import re
from bisect import bisect_right
from collections import Counter
from collections.abc import Iterator
from itertools import accumulate

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bpe import Bpe, default_file
from .common import head_bound, materialise, release, table

KINDS = ("assign", "access", "hex", "guess")
MIN_LOG10 = 8.0

ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{24,}")
_NAMES = ("password", "passwd", "secret", "token", "apikey", "api_key")
_CUES = ("pass", "pwd", "pin", "secret", "token", "credential", "auth", "bearer", "login", "key", "://")
CONTEXT = re.compile(
    r"""(?:(?:pass(?:word|wd|phrase|code)?|pwd|pin|secret|token|credentials?|auth(?:orization)?|login|(?:api|access|private|secret)[_-]?key)["'`]?"""
    r"""(?:\x20{0,8}(?:[:=]{1,2}>?|->)|\x20{1,8}(?:is|was))\x20{0,8}(?:bearer\x20)?|\bbearer\x20{1,8}|://[A-Za-z0-9._-]{1,64}:)["'`]?(?P<value>[^\s"'`<>]{4,})""",
    re.I | re.A,
)

# Common passwords and words in falling order of use (public lists of leaked passwords agree on these).
WORDS = (
    "password 123456 qwerty admin welcome letmein monkey dragon master login abc123 iloveyou sunshine princess football "
    "shadow baseball superman michael jesus ninja mustang access flower hello freedom whatever trustno1 secret summer "
    "winter spring autumn love test user guest root default changeme example sample server system oracle mysql postgres "
    "token apikey key private public demo temp hunter batman thomas daniel jordan soccer hockey killer george charlie "
    "andrew michelle tigger pepper cheese coffee computer internet service database manager company office home house "
    "the and for with that this you are not from have one two three four five six seven eight nine ten red blue green "
    "black white orange purple yellow silver golden star moon sun sky ocean river mountain tree stone fire water earth "
    "passwort hallo schatz geheim motdepasse bonjour soleil amour contrasena hola amor estrella"
).split()
_RANK = {w: math.log10(r + 2) for r, w in reversed(list(enumerate(WORDS)))}
HEAD = 1 << 17
PROSE = re.compile(r"""(?<![^\s"'(])[^\W\d_]{4,24}(?=[\s.,;:!?)"']|\Z)""")
_LEET = str.maketrans("0134@57$!", "oieaastsi")
_ROWS = ("`1234567890-=", "qwertyuiop[]", "asdfghjkl;'", "zxcvbnm,./", "abcdefghijklmnopqrstuvwxyz", "9876543210", "0123456789")
_NEXT = {(a, b) for row in _ROWS for x, y in zip(row, row[1:], strict=False) for a, b in ((x, y), (y, x))} | {
    p for up, down in zip(_ROWS[:3], _ROWS[1:4], strict=True) for x, y in zip(up, down, strict=False) for p in ((x, y), (y, x))
}
_DATE = re.compile(
    r"(?:(?:19|20)\d\d(?:[-/._]?(?:0[1-9]|1[0-2])(?:[-/._]?(?:0[1-9]|[12]\d|3[01]))?)?"
    r"|(?:0?[1-9]|[12]\d|3[01])[-/._](?:0?[1-9]|1[0-2])[-/._](?:19|20)?\d\d)"
)
_CUT = math.log10(2)  # each further segment doubles the orders to try
_MAX_UNIT, _MAX_WALK = 16, 16


def _alphabet(c: str) -> float:
    if c.isdigit():
        return 1.0
    if c.isascii():
        return math.log10(26) if c.isalpha() else math.log10(33)
    return 2.0


class Known:
    """Known words with the log10 of their guesses, and the lengths of those that begin with the same three letters."""

    def __init__(self, cost: dict[str, float]):
        self.cost = cost
        self.lengths: dict[str, tuple[int, ...]] = {}
        grouped: dict[str, set[int]] = {}
        for word in cost:
            grouped.setdefault(word[:3], set()).add(len(word))
        self.lengths = {k: tuple(sorted(v)) for k, v in grouped.items()}


_FIXED = Known(_RANK)


def _case_cost(part: str) -> float:
    """log10 of the ways to set the capitals of a word."""
    upper = sum(c.isupper() for c in part)
    if not upper:
        return 0.0
    if part[0].isupper() and upper == 1 or upper == len(part):
        return _CUT
    return math.log10(sum(math.comb(len(part), k) for k in range(1, min(upper, len(part) - upper) + 1)) or 2)


def _words_at(value: str, low: str, plain: str, i: int, known: Known) -> Iterator[tuple[int, float]]:
    """Known words that begin at i, as they stand or with digits and signs for letters."""
    for text in (low,) if low is plain else (low, plain):
        for size in known.lengths.get(text[i : i + 3], ()):
            cost = known.cost.get(text[i : i + size])
            if cost is not None and i + size <= len(value):
                signs = sum(x != y for x, y in zip(low[i : i + size], text[i : i + size], strict=True))
                yield i + size, cost + math.log10(2 ** min(8, signs)) + _case_cost(value[i : i + size])


def _repeats(value: str) -> Iterator[tuple[int, int, float]]:
    """(start, end, log10 of guesses) of a unit that stands twice or more: the longest stretch for each start and unit.

    Units of up to `_MAX_UNIT` characters are compared at every place. Longer ones are found where `_MAX_UNIT` + 1
    characters stand again: the distance to their last occurrence is the unit. All is linear in the length.
    """
    n = len(value)
    code = np.frombuffer(value.encode("utf-32-le", "surrogatepass"), np.uint32)
    weight = np.concatenate([[0.0], np.cumsum([_alphabet(c) for c in value])])
    best = np.zeros(n, np.int64)
    for unit in range(1, min(_MAX_UNIT, n // 2) + 1):
        differ = np.flatnonzero(np.append(code[:-unit] != code[unit:], True))
        at = np.arange(n - unit + 1)
        same = differ[np.searchsorted(differ, at)] - at  # characters from each place on that stand again a unit later
        count = same // unit + 1
        end = at + count * unit
        found = np.flatnonzero((count > 1) & (end - at >= 3) & (end > best[at]))  # a longer unit only where it reaches further
        best[found] = end[found]
        cost = weight[found + unit] - weight[found] + np.log10(count[found])
        yield from zip(found.tolist(), end[found].tolist(), cost.tolist(), strict=True)
    last: dict[str, int] = {}
    gram, begin, unit = _MAX_UNIT + 1, 0, 0
    for i in range(n - gram + 2):
        here = value[i : i + gram]
        now = i - last.get(here, i) if i <= n - gram else -1
        if now != unit:  # a stretch with one distance has ended: from begin - unit on, text stands again a unit later
            again = i - begin + gram - 1
            if unit > _MAX_UNIT and again >= unit:
                for start in range(begin - unit, begin + again - 2 * unit + 1):
                    count = (begin + again - start) // unit
                    yield start, start + count * unit, float(weight[start + unit] - weight[start] + math.log10(count))
            begin, unit = i, now
        last[here] = i


def _walks(low: str) -> Iterator[tuple[int, int, float]]:
    """(start, end, log10 of guesses) of keyboard walks and runs of the alphabet or digits.

    Of a maximal walk: all parts of up to `_MAX_WALK` characters, and all that begin or end where it does.
    """
    n, i = len(low), 0
    while i < n:
        j, turns = i + 1, 1
        while j < n and (low[j - 1], low[j]) in _NEXT:
            turns += j > i + 1 and (ord(low[j]) - ord(low[j - 1])) != (ord(low[j - 1]) - ord(low[j - 2]))
            j += 1
        if j - i >= 3:
            per = turns * math.log10(4) / (j - i)
            for a in range(i, j - 2):
                near = min(j, a + _MAX_WALK)
                for b in (*range(a + 3, near + 1), *(range(near + 1, j + 1) if a == i else (j,) if near < j else ())):
                    yield a, b, math.log10(47 * (b - a)) + per * (b - a)
        i = max(j - 1, i + 1)


def _segments(value: str, known: Known = _FIXED) -> list[list[tuple[int, float]]]:
    """For each position, the segments that start there: (end, log10 of guesses)."""
    n = len(value)
    low = "".join(c.lower() if len(c.lower()) == 1 else c for c in value)
    plain = low.translate(_LEET)
    plain = low if plain == low else plain
    out: list[list[tuple[int, float]]] = [[] for _ in range(n)]
    for start, end, cost in (*_walks(low), *_repeats(value)):
        out[start].append((end, cost))
    for i in range(n):
        out[i] += _words_at(value, low, plain, i, known)
        if value[i].isdigit() and (m := _DATE.match(value, i)):
            out[i].append((m.end(), math.log10(130 * 365 if m.end() - i > 6 else 130 * 12 if m.end() - i > 4 else 130)))
    return out


def guess_cost(value: str, known: Known = _FIXED) -> float:
    """log10 of the guesses for the cheapest segmentation of the value; 0 for an empty one."""
    n = len(value)
    # best[i] = (cost of the prefix that ends in a brute-force span, cost of one that ends in another segment)
    brute, other = [math.inf] * (n + 1), [math.inf] * (n + 1)
    other[0] = 0.0
    segments = _segments(value, known)
    for i in range(n):
        here = min(brute[i], other[i])
        step = _alphabet(value[i])
        brute[i + 1] = min(brute[i] + step, other[i] + step + (_CUT if i else 0.0), brute[i + 1])
        for end, cost in segments[i]:
            total = here + cost + (_CUT if i else 0.0)
            if total < other[end]:
                other[end] = total
    return min(brute[n], other[n])


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind, end) of the three fixed patterns."""
    found = []
    low = text.lower()
    if any(x in low for x in _NAMES):
        found += [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= 6]
    if "AKIA" in text:
        found += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= 20]
    found += [(m.start(), 2, m.end()) for m in HEX.finditer(text)]
    return sorted(found)


def guess_spans(text: str, base: list[tuple[int, int, int]], min_log10: float, known: Known = _FIXED) -> list[tuple[int, int, int]]:
    """Values in a credential context that take at least 10^min_log10 guesses and lie in no fixed span."""
    low = text.lower()
    if not any(x in low for x in _CUES):
        return []
    found = []
    starts, reach = [a for a, _, _ in base], list(accumulate((b for _, _, b in base), max))
    for m in CONTEXT.finditer(text):
        start, value = m.start("value"), m["value"]
        value = value.split("@", 1)[0] if text.startswith("://", m.start()) else value
        value = value.rstrip(".,;:!?)]}")
        end = start + len(value)
        before = bisect_right(starts, start)
        if len(value) >= 4 and not (before and reach[before - 1] >= end) and guess_cost(value, known) >= min_log10:
            found.append((start, 3, end))
    return found


def _words_of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(word, n): documents that hold each word outside of credential values, by batch."""
    for batch in batches:
        counts: Counter[str] = Counter()
        for text in batch.column(0):
            low = (text.as_py() or "").lower()
            if any(x in low for x in _CUES):
                low = CONTEXT.sub(" ", low)
            counts.update(set(PROSE.findall(low)))
        yield pa.RecordBatch.from_arrays([pa.array(list(counts), pa.string()), pa.array(list(counts.values()), pa.int64())], names=["word", "n"])


def known_words(docs: DataFrame) -> Known:
    """The fixed words, those of the public vocabulary and those of the corpus, each at its lowest cost."""
    public = Bpe(default_file())
    raw, cuts = public.pieces.tobytes(), public.piece_bounds.tolist()
    tokens = (raw[a:b] for a, b in zip(cuts, cuts[1:], strict=False))
    whole = [t[1:].decode() for t in tokens if re.fullmatch(rb" [A-Za-z]{4,24}", t)]
    counts = docs.select("text").mapInArrow(_words_of, "word string, n long").groupBy("word").agg(F.sum("n").alias("n")).where("n > 1")
    counts = materialise(counts, "secrets-words")
    top = [r.word for r in counts.where(F.col("n") >= F.lit(head_bound(counts, HEAD))).orderBy(F.desc("n"), "word").select("word").collect()]  # at most HEAD rows
    release(counts)
    known = dict(_RANK)
    for ranked in (whole, top):
        for rank, word in enumerate(ranked):
            word, cost = word.lower(), math.log10(rank + 2)
            known[word] = min(cost, known.get(word, cost))
    return Known(known)


def render(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in spans)


SCHEMA = "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string, n_guess long"


def scan(docs: DataFrame, min_log10: float = MIN_LOG10) -> DataFrame:
    """All secret spans of every whole text, one row a document."""
    shared = docs.sparkSession.sparkContext.broadcast(known_words(docs))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows: list[tuple] = []
            for text in batch.column(1):
                text = text.as_py() or ""
                base = base_spans(text)
                extra = guess_spans(text, base, min_log10, shared.value)
                kinds = [k for _, k, _ in base]
                rows.append((*(kinds.count(k) for k in range(3)), hashlib.sha256(render(base).encode()).hexdigest(), render(sorted(base + extra)), len(extra)))
            cols = list(zip(*rows, strict=True)) or [()] * 6
            kind = [pa.int64()] * 3 + [pa.string()] * 2 + [pa.int64()]
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), *(pa.array(c, t) for c, t in zip(cols, kind, strict=True))], names=[x.split()[0] for x in SCHEMA.split(", ")])

    return docs.select("doc_id", "text").mapInArrow(run, SCHEMA)


def op1_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(table(spark, sf_dir, "documents"))
