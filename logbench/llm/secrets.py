"""Secret scans with DataFrame functions only.

Three patterns give the base spans. On top, every long token is slid over by a window of WINDOW characters whose Shannon
entropy is kept by incremental counts: a count for each character of the alphabet goes along, and moving one character on
changes those of the leaving and the entering character only. Tokens whose windows pass the threshold of their character
class add an entropy span from the first to the last such window, unless the allow-list or a base span covers them.
Positions are code points, ends exclusive.

A null text counts as empty, and stays null when redacted; repeated rows give repeated rows; an empty table gives no rows.
Texts are scanned whole: matches are gathered GROUP at a time, so that the work grows with the text, not its square. Other
columns of the input play no part and may have any name.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from logbench.llm.common import text_or_empty

#: Patterns of the base kinds. Classes spell out both cases so that every regex engine agrees.
KEYWORDS = "[Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy]"
ASSIGN = rf"""({KEYWORDS})["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = "AKIA[A-Z0-9]+"
HEX = "[0-9a-f]+"
KINDS = ("assign", "access", "hex", "entropy")
MIN_ASSIGN, MIN_ACCESS, MIN_HEX = 8, 16, 32

#: Characters that a candidate token is made of, and its least length, which is also the window.
WINDOW = 20
TOKEN = rf"[A-Za-z0-9+/_=-]{{{WINDOW},}}"
ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_=-"
#: The sign of no occurrence, from which counts go up, and the unit of the sums of the entropy.
ZERO, UNIT = "0", 1 << 32
#: Bits a character that a window must reach, by class: hexadecimal, letters and digits, with signs.
LIMITS = {"hex": 3.03, "alnum": 3.73, "signs": 3.87}
#: Tokens that are no secrets whatever their entropy: identifiers, paths, alphabets, placeholders, words without digits.
ALLOWED = (
    "^[0-9a-fA-F]{8}-[0-9a-fA-F]{4}-[0-9a-fA-F]{4}-[0-9a-fA-F]{4}-[0-9a-fA-F]{12}$",
    "^[^0-9]*$",
    "^[0-9]*$",
    "^/?([a-z0-9_-]+/)+[a-z0-9_-]*$",
    "0123456789|[Aa][Bb][Cc][Dd][Ee][Ff][Gg][Hh]",
    "[Ee][Xx][Aa][Mm][Pp][Ll][Ee]|[Xx]{6}|[Cc][Hh][Aa][Nn][Gg][Ee][Mm][Ee]",
)

#: Matches or spans that are gathered at a time.
GROUP = 256


def located(pieces: Column, matches: Column) -> Column:
    """Array of (start, end, match) from the texts between matches and the matches themselves."""
    # An array that grows is copied for each member, so a walk fills short arrays and puts them into a longer one.
    empty = F.array().cast("array<struct<start:int,end:int,match:string>>")

    def step(state: Column, i: Column) -> Column:
        match = F.element_at(matches, i)
        start = state["at"] + F.length(F.element_at(pieces, i))
        end = start + F.length(match)
        return F.struct(end.alias("at"), F.array_append(state["spans"], F.struct(start.alias("start"), end.alias("end"), match.alias("match"))).alias("spans"))

    def group(state: Column, first: Column) -> Column:
        some = F.aggregate(F.sequence(first, F.least(first + (GROUP - 1), F.size(matches))), F.struct(state["at"].alias("at"), empty.alias("spans")), step, lambda s: F.struct(s["at"].alias("at"), s["spans"].alias("spans")))
        return F.aggregate(F.array(some), state, lambda held, s: F.struct(s["at"].alias("at"), F.array_append(held["groups"], s["spans"]).alias("groups")))

    none = F.array().cast("array<array<struct<start:int,end:int,match:string>>>")
    walked = F.aggregate(F.sequence(F.lit(1), F.size(matches), F.lit(GROUP)), F.struct(F.lit(0).alias("at"), none.alias("groups")), group, lambda s: F.flatten(s["groups"]))
    return F.when(F.size(matches) == 0, empty).otherwise(walked)


def _weigh(count: Column, table: Column) -> Column:
    """count * log2(count) in units of 1 / UNIT, looked up; whole numbers, so that sums don't drift."""
    return F.element_at(table, count + 1)


def hot_windows(token: Column, limit: Column, window: int = WINDOW) -> Column:
    """Struct of first start and last end (in characters of the token, null if none) of windows at or over limit bits.

    token: characters of ALPHABET, window of them at least.
    """
    table = F.array(*(F.lit(round(k * math.log2(k) * UNIT) if k else 0).cast("long") for k in range(window + 2)))

    def places(text: Column) -> Column:
        return F.transform(F.split(text, ""), lambda c: F.position(c, F.lit(ALPHABET)))

    moves = F.greatest(F.lit(0), F.length(token) - window)
    # Windows of entropy >= limit have at most this sum of count * log2(count).
    most = ((F.lit(math.log2(window)) - limit) * (window * UNIT)).cast("long")

    # A string holds the counts: its k-th sign stands for that of the alphabet's k-th character.
    def count(counts: Column, place: Column) -> Column:
        return F.ascii(F.substring(counts, place, F.lit(1))) - ord(ZERO)

    def put(counts: Column, place: Column, n: Column) -> Column:
        return F.overlay(counts, F.char(n + ord(ZERO)), place, 1)

    def enter(state: Column, place: Column) -> Column:
        n = count(state["counts"], place)
        return F.struct((state["total"] + _weigh(n + 1, table) - _weigh(n, table)).alias("total"), put(state["counts"], place, n + 1).alias("counts"))

    def leave(state: Column, place: Column) -> Column:
        n = count(state["counts"], place)
        return F.struct((state["total"] - _weigh(n, table) + _weigh(n - 1, table)).alias("total"), put(state["counts"], place, n - 1).alias("counts"))

    def judged(state: Column, most: Column, end: Column, first: Column, last: Column) -> Column:
        hot = state["total"] <= most
        return F.struct(state.alias("window"), most.alias("most"), end.alias("end"), F.when(first.isNull() & hot, end - window).otherwise(first).alias("first"), F.when(hot, end).otherwise(last).alias("last"))

    def move(held: Column, pair: Column) -> Column:
        # Arrays of one member bind a state to a name.
        left = F.aggregate(F.array(pair["out"]), held["window"], leave)
        return F.aggregate(F.array(F.aggregate(F.array(pair["new"]), left, enter)), held, lambda h, now: judged(now, h["most"], h["end"] + 1, h["first"], h["last"]))

    none = F.lit(None).cast("int")
    begun = F.aggregate(F.slice(places(F.substring(token, 1, window)), 1, window), F.struct(F.lit(0).cast("long").alias("total"), F.lit(ZERO * len(ALPHABET)).alias("counts")), enter)
    pairs = F.zip_with(F.slice(places(token), F.lit(1), moves), F.slice(places(token), F.lit(window + 1), moves), lambda out, new: F.struct(out.alias("out"), new.alias("new")))
    return F.aggregate(pairs, judged(begun, most, F.lit(window), none, none), move, lambda h: F.struct(h["first"].alias("first"), h["last"].alias("last")))


def _limit(token: Column, limits: dict[str, float]) -> Column:
    return F.when(token.rlike("^[0-9a-fA-F]+$"), F.lit(limits["hex"])).when(token.rlike("^[A-Za-z0-9]+$"), F.lit(limits["alnum"])).otherwise(F.lit(limits["signs"]))


def scan(docs: DataFrame, text: str = "text", key: str = "doc_id", window: int = WINDOW, limits: dict[str, float] | None = None, allowed: tuple[str, ...] = ALLOWED, carry: dict[str, Column] | None = None) -> DataFrame:
    """key, base (array of spans) and found (base and entropy spans), each ordered by start, then kind as in KINDS.

    A span is a struct (start, rank, end, kind, match); rank is the kind's place in KINDS. carry: more output columns.
    """
    limits, carry = limits or LIMITS, carry or {}
    rest = list(carry)
    patterns = {"assign": ASSIGN, "access": ACCESS, "hex": f"[0-9a-f]{{{MIN_HEX},}}", "entropy": TOKEN.replace(str(WINDOW), str(window))}
    cut = docs.select(F.col(key).cast("long").alias(key), *(c.alias(n) for n, c in carry.items()), text_or_empty(text).alias("_t"))
    cut = cut.select(key, *rest, *(f(F.col("_t"), k, p) for k, p in patterns.items() for f in (lambda t, k, p: F.regexp_extract_all(t, F.lit(p), F.lit(0)).alias(f"m_{k}"), lambda t, k, p: F.split(t, p, -1).alias(f"p_{k}"))))
    cut = cut.select(key, *rest, *(located(F.col(f"p_{k}"), F.col(f"m_{k}")).alias(k) for k in patterns))

    def spans(kind: str, keep=None) -> Column:
        kept = F.col(kind) if keep is None else F.filter(F.col(kind), keep)
        return F.transform(kept, lambda s: F.struct(s["start"].alias("start"), F.lit(KINDS.index(kind)).alias("rank"), s["end"].alias("end"), F.lit(kind).alias("kind"), s["match"].alias("match")))

    base = F.array_sort(
        F.concat(
            spans("assign", lambda s: F.length(F.regexp_extract(s["match"], ASSIGN, 2)) >= MIN_ASSIGN),
            spans("access", lambda s: F.length(s["match"]) >= MIN_ACCESS),
            spans("hex"),
        )
    )

    def secret(s: Column) -> Column:
        fine = F.lit(True)
        for pattern in allowed:
            fine = fine & ~s["match"].rlike(pattern)
        return fine & ~F.exists(F.col("base"), lambda b: (b["start"] <= s["start"]) & (b["end"] >= s["end"]))

    with_base = cut.select(key, *rest, base.alias("base"), "entropy")
    with_base = with_base.select(key, *rest, "base", F.filter("entropy", secret).alias("entropy"))
    hot = F.transform(F.col("entropy"), lambda s: F.struct(s["start"].alias("start"), s["match"].alias("match"), hot_windows(s["match"], _limit(s["match"], limits), window).alias("hot")))
    hot = with_base.select(key, *rest, "base", F.filter(hot, lambda s: s["hot"]["first"].isNotNull()).alias("hot"))
    added = F.transform(
        F.col("hot"),
        lambda s: F.struct(
            (s["start"] + s["hot"]["first"]).alias("start"), F.lit(3).alias("rank"), (s["start"] + s["hot"]["last"]).alias("end"), F.lit("entropy").alias("kind"),
            F.substring(s["match"], s["hot"]["first"] + 1, s["hot"]["last"] - s["hot"]["first"]).alias("match"),
        ),
    )
    return hot.select(key, *rest, "base", F.array_sort(F.concat("base", added)).alias("found"))


def written(spans: Column) -> Column:
    """kind:start:end, comma-joined."""
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def counts(kind: str) -> Column:
    return F.size(F.filter("base", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")


def digest(found: DataFrame, key: str = "doc_id") -> DataFrame:
    return found.select(key, counts("assign"), counts("access"), counts("hex"), F.sha2(written(F.col("base")), 256).alias("base_sha256"), written(F.col("found")).alias("spans"))


def redact(docs: DataFrame, text: str = "text", key: str = "doc_id", mark: str = "[secret]") -> DataFrame:
    """docs with each found secret replaced by mark; spans that overlap are replaced as one. Null texts stay null."""
    kept = {f"_keep{k}": F.col(f"`{c}`") for k, c in enumerate(docs.columns)}
    found = scan(docs, text, key, carry=kept)
    words = F.col(f"_keep{docs.columns.index(text)}")

    def step(state: Column, s: Column) -> Column:
        before = F.substring(state["part"], state["at"] - state["begin"] + 1, s["start"] - state["at"])
        out = F.when(s["start"] >= state["at"], F.array_append(state["out"], F.concat(before, F.lit(mark)))).otherwise(state["out"])
        return F.struct(F.greatest(state["at"], s["end"]).alias("at"), state["begin"].alias("begin"), state["part"].alias("part"), out.alias("out"))

    # The part of the text that a group of spans is in is cut out once, as finding a place in a long text is dear.
    def group(state: Column, first: Column) -> Column:
        some = F.slice("found", first, GROUP)
        size = F.greatest(F.lit(0), F.array_max(F.transform(some, lambda s: s["end"])) - state["at"])
        begun = F.struct(state["at"].alias("at"), state["at"].alias("begin"), F.substring(words, state["at"] + 1, size).alias("part"), F.array().cast("array<string>").alias("out"))
        done = F.aggregate(some, begun, step, lambda st: F.struct(st["at"].alias("at"), F.array_join(st["out"], "").alias("text")))
        return F.aggregate(F.array(done), state, lambda held, d: F.struct(d["at"].alias("at"), F.array_append(held["texts"], d["text"]).alias("texts")))

    start = F.struct(F.lit(0).alias("at"), F.array().cast("array<string>").alias("texts"))
    done = F.aggregate(F.sequence(F.lit(1), F.size("found"), F.lit(GROUP)), start, group, lambda st: F.concat(F.array_join(st["texts"], ""), F.substring(words, st["at"] + 1, F.length(words))))
    cleaned = F.when(words.isNull() | (F.size("found") == 0), words).otherwise(done)
    return found.select(*((cleaned if c == text else F.col(f"_keep{k}")).alias(c) for k, c in enumerate(docs.columns)))
