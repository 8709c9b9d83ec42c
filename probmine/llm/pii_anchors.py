"""Personal data by anchor expansion.

An Aho-Corasick automaton finds anchors in one pass: at-signs, URI schemes, identifier cues, plus
signs before a digit. Local parsers then read left and right of an anchor, fix the span's boundaries
and validate it. Numeric kinds (dotted quads, card numbers) are anchored at digit runs.

Base kinds: email, ip, card, phone. Added kinds: handle (an @name that is no address), url_user
(user part of scheme://user:...@host), account (a number after an account or identity cue), iban
(with its mod-97 check). Added spans never overlap base spans.

Defined results: null or empty text has no spans; repeated rows give equal rows; a doc_id may be
null; a very long text is searched whole, each pattern in time in proportion to it; other columns are
ignored by `report` and kept by `redacted`; an empty table gives an empty result.
"""

from __future__ import annotations

import re
import string

import ahocorasick
from pyspark.sql import DataFrame

from . import spans
from .spans import Span

BASE_KINDS = ["email", "ip", "card", "phone"]
KINDS = [*BASE_KINDS, "iban", "account", "url_user", "handle"]

#: Identifier cues, each followed by a separator and the identifier.
CUES = ["account", "acct", "passport", "ssn", "social security", "tax id", "customer id", "iban", "licence no", "license no", "konto", "compte", "cuenta"]
SCHEMES = ["://", "mailto:"]

_LOCAL = frozenset(string.ascii_letters + string.digits + "._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_QUAD = re.compile(r"(?<![0-9])[0-9]+\.[0-9]+\.[0-9]+\.[0-9]+")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_AFTER_CUE = re.compile(r"(?:\x20*(?:number|no\.?|nr\.?|#))?\x20*[:=#]?\x20*([A-Z0-9][A-Z0-9-]{4,33})(?![A-Za-z0-9])")
#: Digits that an identifier after a cue has at least.
LEAST_DIGITS = 3
_HANDLE = re.compile(r"@([A-Za-z_][A-Za-z0-9_]{2,29})(?![A-Za-z0-9_@.])")
_USER = re.compile(r"://([A-Za-z0-9._%+-]+)(?::[^\s@/]*)?@")
_LOWER = str.maketrans(string.ascii_uppercase, string.ascii_lowercase)


def automaton() -> ahocorasick.Automaton:
    """Anchors with their kinds; cues in lower case, in capitals and with a capital first letter."""
    a = ahocorasick.Automaton()
    a.add_word("@", ("at", 1))
    for d in string.digits:
        a.add_word("+" + d, ("plus", 2))
    for s in SCHEMES:
        a.add_word(s, ("scheme", len(s)))
    for cue in CUES:
        for form in {cue, cue.upper(), cue.capitalize(), cue.title()}:
            a.add_word(form, ("cue", len(form)))
    a.make_automaton()
    return a


def luhn(digits: str) -> bool:
    total = 0
    for i, d in enumerate(reversed(digits)):
        n = int(d) * (1 + i % 2)
        total += n - 9 * (n > 9)
    return total % 10 == 0


def iban_valid(value: str) -> bool:
    v = value.replace("-", "").upper()
    if not re.fullmatch(r"[A-Z]{2}[0-9]{2}[A-Z0-9]{10,30}", v):
        return False
    return int("".join(str(int(c, 36)) for c in v[4:] + v[:4])) % 97 == 1


class Finder:
    """Spans of a text: find(text) gives base and added spans. Built on first use, so it pickles small."""

    def __init__(self):
        self._anchors = None

    def __getstate__(self):
        return {"_anchors": None}

    def __call__(self, text: str) -> tuple[list[Span], list[Span]]:
        if self._anchors is None:
            self._anchors = automaton()
        base: list[Span] = []
        added: list[Span] = []
        mail_end = phone_end = 0
        for last, (kind, width) in self._anchors.iter(text):
            at = last - width + 1
            if kind == "at":
                start = at
                while start > mail_end and text[start - 1] in _LOCAL:
                    start -= 1
                domain = _DOMAIN.match(text, at + 1) if start < at else None
                if domain:
                    base.append(("email", start, domain.end()))
                    mail_end = domain.end()
                elif (at == 0 or not text[at - 1].isalnum()) and (m := _HANDLE.match(text, at)):
                    added.append(("handle", at, m.end()))
            elif kind == "plus":
                if at >= phone_end and (m := _PHONE.match(text, at)):
                    phone_end = m.end()
                    if 9 <= sum(c in string.digits for c in m.group()) <= 15:
                        base.append(("phone", at, m.end()))
            elif kind == "scheme":
                if width == 3 and (m := _USER.match(text, at)):
                    added.append(("url_user", m.start(1), m.end(1)))
            elif (at == 0 or not text[at - 1].isalnum()) and (m := _AFTER_CUE.match(text, last + 1)):
                value = m.group(1)
                if sum(c in string.digits for c in value) >= LEAST_DIGITS:
                    added.append(("iban" if iban_valid(value) else "account", m.start(1), m.end(1)))
        for m in _QUAD.finditer(text):
            if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in m.group().split(".")):
                base.append(("ip", m.start(), m.end()))
        for m in _CARD.finditer(text):
            if m.end() - m.start() >= 12:
                digits = m.group().replace(" ", "").replace("-", "")
                if 12 <= len(digits) <= 19 and luhn(digits):
                    base.append(("card", m.start(), m.end()))
        cover = spans.Cover(base)
        return base, [s for s in added if not cover.meets(s[1], s[2])]


def report(docs: DataFrame) -> DataFrame:
    return spans.span_report(docs, Finder(), BASE_KINDS, KINDS)


def redacted(docs: DataFrame) -> DataFrame:
    return spans.masked(docs, Finder(), lambda kind: f"[{kind.upper()}]")
