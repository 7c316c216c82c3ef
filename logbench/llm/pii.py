"""Personal data by anchor expansion.

One Aho-Corasick pass over a text finds anchors: at-signs, '+' or '.' before digits, neighbouring digits, schemes and
identifier cues. A deterministic parser for each kind expands from the anchor, left to the end of that kind's last match
at most, and validates what it has. Addresses, networks, cards and phones give the base spans; user names and passwords
in URLs and account numbers after cues (IBAN with its checksum) are added. Positions are code points, ends exclusive.

A null text counts as empty; repeated rows give repeated rows; a match that fails its check is consumed, not retried. An
empty table gives no rows; texts are scanned whole, and runs of digits of any length count. scan() and digest() read the
key and the text alone, so other columns may have any name; mask() keeps them.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import ahocorasick
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from logbench.llm.common import map_rows, text_column, text_or_empty

BASE_KINDS = ("email", "ip", "card", "phone")
KINDS = (*BASE_KINDS, "login", "account")

#: Characters and boundaries of each kind.
LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
DOMAIN = re.compile(r"[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
NETWORK = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
LOGIN = re.compile(r"([A-Za-z0-9._~%+-]+):([^\s/@:]+)@")
ACCOUNT = re.compile(r"[\x20:#=.]{0,4}(?:(?:no|nr|number)[.:\x20#]{1,3})?([A-Z]{2}[0-9]{2}(?:[\x20]?[A-Z0-9]){10,30}|[0-9](?:[\x20-]?[0-9]){7,16})(?![A-Za-z0-9])")
SCHEMES = ("http://", "https://", "ftp://", "ssh://", "postgres://", "mysql://", "redis://", "amqp://", "mongodb://")
CUES = ("iban", "IBAN", "Iban", "account", "Account", "ACCOUNT", "acct", "Acct", "Konto", "konto", "compte", "cuenta")

DIGITS = "0123456789"


def automaton() -> ahocorasick.Automaton:
    """Patterns to (kind of anchor, length)."""
    a = ahocorasick.Automaton()
    words = {"@": "email"}
    words |= {f".{d}": "ip" for d in DIGITS} | {f"+{d}": "phone" for d in DIGITS}
    words |= {f"{d}{gap}{e}": "card" for d in DIGITS for e in DIGITS for gap in ("", " ", "-")}
    words |= dict.fromkeys(SCHEMES, "login") | dict.fromkeys(CUES, "account")
    for word, kind in words.items():
        a.add_word(word, (kind, len(word)))
    a.make_automaton()
    return a


def luhn(digits: str) -> bool:
    total = 0
    for k, c in enumerate(reversed(digits)):
        n = ord(c) - 48
        if k % 2:
            n = n * 2 - 9 * (n > 4)
        total += n
    return total % 10 == 0


def iban(text: str) -> bool:
    """Country, check digits and the remainder 1 by 97."""
    plain = text.replace(" ", "").upper()
    return 15 <= len(plain) <= 34 and int("".join(str(int(c, 36)) for c in plain[4:] + plain[:4])) % 97 == 1


def byte(digits: str) -> bool:
    """Whether a number of any length, zeros before it included, is 255 at most."""
    plain = digits.lstrip("0")
    return len(plain) <= 3 and int(plain or 0) <= 255


def only_digits(text: str) -> str:
    return "".join(c for c in text if c in DIGITS)


def find(text: str, anchors: ahocorasick.Automaton) -> list[tuple[int, int, int]]:
    """(start, rank of the kind, end), ordered."""
    out: list[tuple[int, int, int]] = []
    done = dict.fromkeys(KINDS, 0)

    def keep(kind: str, start: int, end: int, good: bool) -> None:
        done[kind] = end
        if good:
            out.append((start, KINDS.index(kind), end))

    for last, (kind, size) in anchors.iter(text):
        at = last - size + 1
        if kind == "card":
            if at >= done["card"]:
                end = CARD.match(text, at).end()
                digits = only_digits(text[at:end])
                keep("card", at, end, 12 <= len(digits) <= 19 and luhn(digits))
        elif kind == "email":
            start = at
            while start > done["email"] and text[start - 1] in LOCAL:
                start -= 1
            if start < at and (m := DOMAIN.match(text, at + 1)):
                keep("email", start, m.end(), True)
        elif kind == "ip":
            start = at
            while start > done["ip"] and text[start - 1] in DIGITS:
                start -= 1
            if start < at and (m := NETWORK.match(text, start)):
                keep("ip", start, m.end(), all(byte(p) for p in m[0].split(".")))
        elif kind == "phone":
            if at >= done["phone"] and (m := PHONE.match(text, at)):
                keep("phone", at, m.end(), 9 <= len(only_digits(m[0])) <= 15)
        elif kind == "login":
            if last + 1 >= done["login"] and (m := LOGIN.match(text, last + 1)):
                keep("login", m.start(1), m.end(2), True)
        elif last + 1 >= done["account"] and (m := ACCOUNT.match(text, last + 1)):
            keep("account", m.start(1), m.end(1), m[1][:1].isdigit() or iban(m[1]))
    out.sort()
    return out


def written(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in spans)


def scan(docs: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """key and spans: array of (start, end, kind)."""

    def make():
        anchors = automaton()

        def work(rows) -> Iterator[tuple]:
            for key_value, words in rows:
                yield key_value, [{"start": a, "end": b, "kind": KINDS[k]} for a, k, b in find(words, anchors)]

        return work

    return map_rows(docs.select(F.col(key).cast("long"), text_or_empty(text)), make, f"{key} long, spans array<struct<start:int,end:int,kind:string>>")


def digest(docs: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """Counts by base kind, digest of the base spans, and all spans as one string."""

    def make():
        anchors = automaton()

        def work(rows) -> Iterator[tuple]:
            for key_value, words in rows:
                spans = find(words, anchors)
                base = [s for s in spans if s[1] < len(BASE_KINDS)]
                counts = [sum(s[1] == k for s in base) for k in range(len(BASE_KINDS))]
                yield key_value, *counts, hashlib.sha256(written(base).encode()).hexdigest(), written(spans)

        return work

    ddl = f"{key} long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string"
    return map_rows(docs.select(F.col(key).cast("long"), text_or_empty(text)), make, ddl)


def masked(text: str, anchors: ahocorasick.Automaton) -> str:
    parts, at = [], 0
    for a, k, b in find(text, anchors):
        if a >= at:
            parts += [text[at:a], f"[{KINDS[k]}]"]
        at = max(at, b)
    return "".join(parts) + text[at:]


def mask(docs: DataFrame, text: str = "text") -> DataFrame:
    """docs with each span replaced by its kind in brackets; spans that overlap are replaced as one. Null texts stay null."""

    def make():
        anchors = automaton()
        return lambda words: masked(words, anchors)

    cleaned = F.when(F.col(text).isNotNull(), text_column(docs.sparkSession, make, "string", text))
    return docs.select(*(cleaned.alias(c) if c == text else F.col(f"`{c}`") for c in docs.columns))
