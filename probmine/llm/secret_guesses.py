"""Secrets by context and guess cost.

Values in a credential context get a guess cost: the least number of guesses, in log10, over all
segmentations into dictionary words, dates, repeats, keyboard walks and brute-force spans. The
dynamic programme keeps, for each prefix, the cheapest segmentation; a segment multiplies guesses
and each further segment costs a factor of its rank, so that many cheap pieces don't beat one.

Segments. Words: common passwords, then the RANKED_WORDS most frequent words of the corpus, by rank. Dates.
Repeats: a unit of up to UNIT characters, itself no repeat, with all its copies, at the unit's own least cost. Walks over a keyboard
of up to UNIT keys, or whole. Any other run of letters in one case that could be spoken is a guess from
10**WORD_LOG10_GUESSES words. Brute force: the alphabet for each character.

Base kinds: assign, access, hex. The method adds kind `guessed`: values of wider credential contexts
(pwd, passphrase, bearer, credential, private key, login phrases) and values after a base cue with an
unusual separator, where the cheapest guess takes at least 10**MIN_LOG10_GUESSES guesses; and any value
of those contexts that reaches past a base span it overlaps. After a mere blank or "is", a value of nothing but
spoken runs and marks between them is prose.

Defined results: null or empty text has no spans; repeated rows give equal rows; values of any length are costed
whole; other columns are ignored by `report` and kept by `redacted`; an empty table gives an empty result.
"""

from __future__ import annotations

import math
import re
import string
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import corpus, spans
from .spans import Span

BASE_KINDS = ["assign", "access", "hex"]
KINDS = [*BASE_KINDS, "guessed"]
MIN_LOG10_GUESSES = 8.0
WORD_LOG10_GUESSES = 7.0
#: Words of the corpus in the dictionary: what is collected and broadcast at most.
RANKED_WORDS = 20_000
BANDS = 16
#: Longest unit of a repeat, longest part of a walk.
UNIT = 32
#: Distinct words that a task counts before it hands them on.
_HELD = 200_000

#: Common passwords and words by rank.
WORDS = (
    "password 123456 qwerty letmein admin welcome login abc123 monkey dragon master secret token test example user guest root pass "
    "default change changeme please hello world love shadow sunshine princess football baseball summer winter spring autumn "
    "server database access private public demo sample temp none null true false your here value insert placeholder"
).split()
#: Rows of a keyboard.
KEY_ROWS = ["`1234567890-=", "qwertyuiop[]\\", "asdfghjkl;'", "zxcvbnm,./", "qwertzuiop", "azertyuiop"]
_LEET = str.maketrans("4301$@57!", "aeoisasti")
_LETTERS = re.compile(rb"[a-z]{3,15}")

_ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
_ACCESS = re.compile(r"AKIA[A-Z0-9]{16,}")
_HEX = re.compile(r"[0-9a-f]{24,}")
#: Each match of a pattern has one of its cues, in any case.
_ASSIGN_CUES = ("passw", "secret", "token", "apikey", "api_key")
_WIDER_CUES = ("pwd", "passw", "passphrase", "pass ", "pass:", "pass=", "pass'", 'pass"', "pass-", "pin", "credential", "bearer", "auth", "key", "secret", "token")
_WIDER = re.compile(
    r"""(?<![A-Za-z])(?:pwd|pass(?:word|wd|phrase)?|pin[ _-]?code|credentials?|bearer|auth(?:orization)?|(?:private|access|client|secret|api)[ _-]?(?:key|secret|token)|secret|token)"""
    r"""["']?(\x20*(?::=|=>|->|[:=]|\x20is\x20|\x20)\x20*)(["'<(]?)([!-~]{6,})""",
    re.I | re.A,
)
#: A whole run of letters in one case, or capitalised, with a vowel and fewer than six consonants in a row.
_SPOKEN = r"(?<![A-Za-z])(?=[A-Za-z]*[AEIOUYaeiouy])(?![A-Za-z]*[B-DF-HJ-NP-TV-XZb-df-hj-np-tv-xz]{6})(?:[A-Z]?[a-z]+|[A-Z]+)(?![A-Za-z])"
_WORD = re.compile(_SPOKEN)
_PROSE = re.compile(rf"{_SPOKEN}(?:[-'/&.,;:]+{_SPOKEN})*")
_DATES = [(re.compile(p), math.log10(g)) for p, g in ((r"(?:19|20)[0-9]{2}[-/.]?(?:0[1-9]|1[0-2])[-/.]?(?:0[1-9]|[12][0-9]|3[01])", 365 * 120), (r"(?:0[1-9]|[12][0-9]|3[01])[-/.]?(?:0[1-9]|1[0-2])[-/.]?(?:19|20)?[0-9]{2}", 365 * 120), (r"(?:19|20)[0-9]{2}", 120))]


def _adjacent() -> dict[str, set[str]]:
    near: dict[str, set[str]] = {}
    for row in [*KEY_ROWS, string.ascii_lowercase, string.digits]:
        for a, b in zip(row, row[1:]):
            near.setdefault(a, set()).add(b)
            near.setdefault(b, set()).add(a)
    return near


_NEAR = _adjacent()


def _alphabet(piece: str) -> float:
    size = 0
    for chars in (string.ascii_lowercase, string.ascii_uppercase, string.digits):
        size += len(chars) * any(c in chars for c in piece)
    return math.log10(max(10, size + 32 * any(not c.isalnum() for c in piece)))


def word_ranks(docs: DataFrame, rows: int = RANKED_WORDS) -> list[str]:
    """The most frequent runs of 3 to 15 letters over all documents, most frequent first; ties by word.

    Counts fall into BANDS bands an octave; whole bands come, from the top, while they have at most `rows` words. So
    the driver gets the sizes of bands and those words, whatever the number of tasks.
    """

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter = Counter()

        def out():
            batch = pa.RecordBatch.from_arrays([pa.array([w.decode() for w in seen], pa.string()), pa.array(list(seen.values()), pa.int64())], names=["word", "n"])
            seen.clear()
            return batch

        for batch in batches:
            for text in batch.column(0).to_pylist():
                seen.update(_LETTERS.findall((text or "").encode().lower()))
                if len(seen) > _HELD:
                    yield out()
        yield out()

    counts = docs.select(F.col("text").cast("string").alias("text")).mapInArrow(count, "word string, n long").groupBy("word").agg(F.sum("n").alias("n"))
    counts = corpus.stored(counts.withColumn("band", F.floor(F.log2("n") * BANDS).cast("int")), "words")
    least, room = None, rows
    for r in sorted(counts.groupBy("band").agg(F.count(F.lit(1)).alias("n")).collect(), reverse=True):
        room -= r.n
        if room < 0:
            break
        least = r.band
    if least is None:
        return []
    return [r.word for r in sorted(counts.where(F.col("band") >= least).select("n", "word").collect(), key=lambda r: (-r.n, r.word))]


class Guesser:
    """Least guesses of a value under a ranked dictionary."""

    def __init__(self, words: list[str] = ()):
        self.rank: dict[str, int] = {}
        for w in [*WORDS, *words]:
            self.rank.setdefault(w, len(self.rank) + 1)
        self.longest = max(map(len, self.rank))

    def cost(self, value: str) -> float:
        """log10 of the least guesses that reach the value."""
        n = len(value)
        low = value.lower()
        if len(low) != n:  # a letter whose small form is two
            low = "".join(c if len(c.lower()) > 1 else c.lower() for c in value)
        plain = low.translate(_LEET)
        per_char = _alphabet(value)
        walk = [1] * (n + 1)
        for i in range(n - 2, -1, -1):
            walk[i] = walk[i + 1] + 1 if low[i + 1] in _NEAR.get(low[i], ()) else 1
        repeats: dict[int, list[tuple[int, int]]] = {}
        for unit in range(1, min(UNIT, n // 2) + 1):
            same = 0
            for i in range(n - unit - 1, -1, -1):
                same = same + 1 if value[i] == value[i + unit] else 0
                if same >= unit:
                    repeats.setdefault(i, []).append((unit, 1 + same // unit))
        units: dict[str, float] = {}
        best = [0.0] + [math.inf] * n
        brute = [0.0] + [math.inf] * n  # cheapest ending in a brute-force span
        for i in range(n):
            here = best[i]
            step = math.log10(2 + i) if i else 0.0  # of one more segment
            brute[i + 1] = min(here + step, brute[i]) + per_char
            for size in range(3, min(self.longest, n - i) + 1):
                part = low[i : i + size]
                rank = self.rank.get(part)
                if seen := rank or self.rank.get(plain[i : i + size]):
                    cost = here + step + math.log10(seen + 1) + (0.3 if value[i : i + size] != part else 0) + (0.3 if not rank else 0)
                    best[i + size] = min(best[i + size], cost)
            if m := _WORD.match(value, i):
                best[m.end()] = min(best[m.end()], here + step + WORD_LOG10_GUESSES + (0.3 if m.group() != low[i : m.end()] else 0))
            for pattern, guesses in _DATES:
                if m := pattern.match(value, i):
                    best[m.end()] = min(best[m.end()], here + step + guesses)
            for unit, copies in repeats.get(i, ()):
                part = value[i : i + unit]
                if part in (part + part)[1:-1]:
                    continue  # copies of a smaller unit
                if part not in units:
                    units[part] = per_char if unit == 1 else self.cost(part)
                end = i + unit * copies
                best[end] = min(best[end], here + step + units[part] + math.log10(copies))
            for keys in {*range(3, min(walk[i], UNIT) + 1), walk[i]} if walk[i] >= 3 else ():
                best[i + keys] = min(best[i + keys], here + step + math.log10(47) + (keys - 1) * math.log10(2))
            best[i + 1] = min(best[i + 1], brute[i + 1])
        return best[n]


def guess_cost(value: str) -> float:
    """log10 of the least guesses under the fixed words alone."""
    return Guesser().cost(value)


class Finder:
    """Base and added spans of a text; `words` is a ranked list, or a broadcast of one."""

    def __init__(self, words=()):
        self._words, self._guesser = words, None

    def __getstate__(self):
        return {"_words": self._words, "_guesser": None}

    def __call__(self, text: str) -> tuple[list[Span], list[Span]]:
        if self._guesser is None:
            self._guesser = Guesser(getattr(self._words, "value", self._words))
        low = text.lower()
        base = []
        if any(cue in low for cue in _ASSIGN_CUES):
            base += [("assign", m.start(), m.end()) for m in _ASSIGN.finditer(text) if m.end(2) - m.start(2) >= 6]
        base += [("access", m.start(), m.end()) for m in _ACCESS.finditer(text)]
        base += [("hex", m.start(), m.end()) for m in _HEX.finditer(text)]
        added = []
        cover = spans.Cover(base)
        for m in _WIDER.finditer(text) if any(cue in low for cue in _WIDER_CUES) else ():
            value = m.group(3)
            if m.group(2) in ("'", '"') and m.group(2) in value:
                value = value[: value.rindex(m.group(2))]
            value = value.rstrip("\"'>),.;:!?")
            start, end = m.start(3), m.start(3) + len(value)
            if len(value) < 6 or cover.holds(start, end):
                continue
            prose = m.group(1).strip() in ("", "is") and _PROSE.fullmatch(value)
            if cover.meets(start, end) or not prose and self._guesser.cost(value) >= MIN_LOG10_GUESSES:
                added.append(("guessed", start, end))
        return base, added


def find(text: str) -> tuple[list[Span], list[Span]]:
    """Base and added spans under the fixed words alone."""
    return Finder()(text)


def finder(docs: DataFrame) -> Finder:
    """The finder whose dictionary has the words of these documents."""
    return Finder(docs.sparkSession.sparkContext.broadcast(word_ranks(docs)))


def report(docs: DataFrame) -> DataFrame:
    return spans.span_report(docs, finder(docs), BASE_KINDS, KINDS)


def redacted(docs: DataFrame) -> DataFrame:
    """The documents with each secret replaced by [SECRET]."""
    return spans.masked(docs, finder(docs), lambda kind: "[SECRET]")
