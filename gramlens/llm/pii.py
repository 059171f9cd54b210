"""Personal data by anchor expansion.

One Aho-Corasick pass over a text finds anchors (at-signs, plus signs, digits, schemes and identifier cues).
From each anchor a deterministic local parser runs to the edges of the address or account and validates it.
Accounts are searched from a cue to the next cue or the end of the text; an account has its country's length, or else
ends with the longest run of whole groups that passes the checksum.
Every parser is linear in what it reads and starts behind the last span of its kind, so that the spans of a
kind never overlap and a text of any length is read about once.

Cues and schemes count in any case of letters. What follows a secret's cue must look made (a digit in it, or capitals
inside), so "password: otherwise" is none.

Kinds: email, ip, card and phone (the base), then url, iban and secret. A null text is an empty text; an empty
text has no spans. Rows are independent, so repeated rows and ids give repeated results; other columns of the
input are ignored.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from gramlens.llm.common import texts_of

BASE_KINDS = ("email", "ip", "card", "phone")
KINDS = (*BASE_KINDS, "url", "iban", "secret")
_ORDER = {k: i for i, k in enumerate(KINDS)}

_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_DOTTED = re.compile(r"[0-9]+(?:\.[0-9]+)*")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_URL = re.compile(r"[^\s<>\"'`{}|\\^\[\]]+")
_ACCOUNT = re.compile(r"[A-Z]{2}[0-9]{2}")
_ACCOUNT_END = re.compile(r"(?:\x20?[A-Z0-9]){0,30}")
_SECRET = re.compile(r"[\x20\t]*[=:]{1,2}[\x20\t]*[\"']?([A-Za-z0-9_+/=.-]{8,})")

#: Schemes and identifier cues.
SCHEMES = ("http://", "https://", "ftp://", "mailto:")
CUES = ("iban", "account", "token", "secret", "password", "passwd", "api_key", "api-key", "api key", "apikey", "access_key", "access-key", "access key")
#: Characters of an account by country.
ACCOUNT_LENGTHS = {c: n for n, cs in {
    15: "NO", 16: "BE", 18: "DK FI FO GL NL", 19: "MK SI", 20: "AT BA EE KZ LT LU XK", 21: "CH HR LI LV", 22: "BG BH CR DE GB GE IE ME RS VA", 23: "AE GI IL IQ TL",
    24: "AD CZ ES MD PK RO SA SE SK TN VG", 25: "LY PT ST", 26: "IS TR", 27: "FR GR IT MC MR SM", 28: "AL AZ BY CY DO GT HU LB PL SV", 29: "BR EG PS QA UA", 30: "JO KW MU", 31: "MT SC", 32: "LC"}.items() for c in cs.split()}

_AUTOMATON = None


def _automaton() -> ahocorasick.Automaton:
    global _AUTOMATON
    if _AUTOMATON is None:
        a = ahocorasick.Automaton()
        for c in "0123456789":
            a.add_word(c, ("digit", 1))
        a.add_word("@", ("at", 1))
        a.add_word("+", ("plus", 1))
        for group, words in (("scheme", SCHEMES), ("cue", CUES)):
            for w in words:
                a.add_word(w, (group, len(w)))
        a.make_automaton()
        _AUTOMATON = a
    return _AUTOMATON


def _luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if i % 2:
            d = d * 2 - 9 if d > 4 else d * 2
        total += d
    return total % 10 == 0


def _iban_ok(code: str) -> bool:
    code = code.replace(" ", "")
    moved = code[4:] + code[:4]
    return 15 <= len(code) <= 34 and int("".join(str(int(c, 36)) for c in moved)) % 97 == 1


def _account_end(text: str, at: int) -> int | None:
    """Where the account that starts at `at` ends, if there is one."""
    stop = _ACCOUNT_END.match(text, at + 4).end()
    ends = [at + i + 1 for i in range(stop - at) if text[at + i] != " "]
    known = ACCOUNT_LENGTHS.get(text[at:at + 2], 0)
    if 15 <= known <= len(ends) and _iban_ok(text[at:ends[known - 1]]):
        return ends[known - 1]
    for end in reversed(ends[14:]):
        if (end == stop or text[end] == " ") and _iban_ok(text[at:end]):
            return end
    return None


def _accounts(text: str, lo: int, hi: int) -> Iterator[tuple[int, int, str]]:
    """Accounts that start from lo on and before hi."""
    while m := _ACCOUNT.search(text, lo, hi):
        end = _account_end(text, m.start())
        if end:
            yield m.start(), end, "iban"
        lo = end or m.start() + 1


def _lowered(text: str) -> str:
    """The text in lower case, character for character."""
    low = text.lower()
    return low if len(low) == len(text) else "".join([c.lower() if c.isascii() else c for c in text])


def _looks_made(value: str) -> bool:
    """Whether a value may be a password or key rather than a word: a digit in it, or capitals behind its first letter."""
    return any(c.isdigit() for c in value) or any(c.isupper() for c in value[1:]) and any(c.islower() for c in value)


def find_spans(text: str) -> list[tuple[int, int, str]]:
    """All spans of a text as (start, end, kind), by start and then by kind as listed in KINDS."""
    out: list[tuple[int, int, str]] = []
    email_end = dotted_end = card_end = phone_end = url_end = cue_end = word_end = 0
    cue_from = None
    for last, (kind, size) in _automaton().iter(_lowered(text)):
        at = last - size + 1
        if kind == "digit":
            if at >= dotted_end:
                m = _DOTTED.match(text, at)
                dotted_end = m.end()
                groups, pos = m.group().split("."), at
                for k in range(0, len(groups) - 3, 4):
                    four = groups[k:k + 4]
                    end = pos + sum(map(len, four)) + 3
                    if all(len(g.lstrip("0")) <= 3 and int(g.lstrip("0")[:3] or 0) <= 255 for g in four):
                        out.append((pos, end, "ip"))
                    pos = end + 1
            if at >= card_end:
                m = _CARD.match(text, at)
                card_end = m.end() if m else at + 1
                if m and card_end - at <= 40:
                    digits = re.sub(r"[^0-9]", "", m.group())
                    if 12 <= len(digits) <= 19 and _luhn(digits):
                        out.append((at, card_end, "card"))
        elif kind == "at":
            lo = at
            while lo > email_end and text[lo - 1] in _LOCAL:
                lo -= 1
            if lo < at and (m := _DOMAIN.match(text, at + 1)):
                email_end = m.end()
                out.append((lo, email_end, "email"))
        elif kind == "plus":
            if at >= phone_end and (m := _PHONE.match(text, at)):
                phone_end = m.end()
                if 9 <= sum(c.isdigit() for c in m.group()) <= 15:
                    out.append((at, phone_end, "phone"))
        elif kind == "scheme":
            if at >= url_end and (m := _URL.match(text, last + 1)):
                end = m.end()
                while end > last + 1 and text[end - 1] in ".,;:!?)":
                    end -= 1
                if end > last + 1:
                    url_end = end
                    out.append((at, end, "url"))
        elif at >= cue_end:
            if cue_from is not None:
                out += (found := list(_accounts(text, cue_from, at)))
                cue_end = max([cue_end, *(f[1] for f in found)])
            cue_from = max(last + 1, cue_end)
            if at >= max(cue_end, word_end) and (m := _SECRET.match(text, last + 1)):
                if not _looks_made(m.group(1)):
                    word_end = m.end(1)  # nor does any part of it
                    continue
                account = _ACCOUNT.match(text, m.start(1)) and _account_end(text, m.start(1)) or 0
                if account < m.end(1):  # else the accounts behind the cue have it
                    cue_end = cue_from = m.end(1)
                    out.append((m.start(1), cue_end, "secret"))
    if cue_from is not None:
        out += _accounts(text, cue_from, len(text))
    out.sort(key=lambda s: (s[0], _ORDER[s[2]]))
    return out


def _said(spans) -> str:
    return ",".join(f"{k}:{a}:{b}" for a, b, k in spans)


SCHEMA = "doc_id bigint, n_email bigint, n_ip bigint, n_card bigint, n_phone bigint, base_sha256 string, spans string"


def _scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        counts: list[list[int]] = [[] for _ in BASE_KINDS]
        digests, said = [], []
        for text in texts_of(batch, "text"):
            spans = find_spans(text)
            base = [s for s in spans if _ORDER[s[2]] < len(BASE_KINDS)]
            for k, col in zip(BASE_KINDS, counts):
                col.append(sum(s[2] == k for s in base))
            digests.append(hashlib.sha256(_said(base).encode()).hexdigest())
            said.append(_said(spans))
        yield pa.RecordBatch.from_arrays(
            [batch.column("doc_id"), *(pa.array(c, pa.int64()) for c in counts), pa.array(digests, pa.string()), pa.array(said, pa.string())],
            names=["doc_id", *(f"n_{k}" for k in BASE_KINDS), "base_sha256", "spans"])


def find_personal_data(docs: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """One row per document with the number of spans of each base kind, a digest of the base and all spans.

    No shuffle: each scan task hands Arrow batches to the parsers.
    """
    return docs.select(F.col(doc_id).cast("bigint").alias("doc_id"), F.col(text).cast("string").alias("text")).mapInArrow(_scan, SCHEMA)


def redact(text: str | None) -> str:
    """The text with every span replaced by its kind in angle brackets; of overlapping spans the first stays."""
    out, at = [], 0
    for a, b, kind in find_spans(text or ""):
        if a >= at:
            out += [(text or "")[at:a], f"<{kind}>"]
            at = b
    return "".join(out) + (text or "")[at:]
