"""Templates of queries: what varies becomes a slot, an auxiliary query finds values that give results, instances fill in."""

from __future__ import annotations

import re
from collections import Counter
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from logbench.operators.querylog import TOKEN
from logbench.plans import lower
from logbench.plans import sparql as Q
from logbench.plans.layouts import Layout

LIMIT = 1000
SLOT = re.compile(r"\{\{(\w+)\}\}")


def make(query: str, parts: dict[str, str]) -> str:
    """Template of a query: each slot's text, which must occur, becomes {{slot}}."""
    for slot, part in parts.items():
        if part not in query:
            raise ValueError(f"{part!r} does not occur")
        query = query.replace(part, "{{" + slot + "}}")
    return query


def slots(template: str) -> list[str]:
    return list(dict.fromkeys(SLOT.findall(template)))


def propose(members: DataFrame, queries: DataFrame) -> DataFrame:
    """cid, pos, variants, example of token positions that differ among a cluster's members of its commonest token count."""
    tokens = F.regexp_extract_all("canon", F.lit(TOKEN), F.lit(0))
    rows = members.join(queries.select("qid", "canon"), "qid").withColumn("t", tokens).withColumn("n", F.size("t"))
    common = rows.groupBy("cid", "n").agg(F.count("*").alias("k")).groupBy("cid").agg(F.max(F.struct("k", "n")).alias("m")).select("cid", F.col("m.n").alias("n"))
    each = rows.join(common, ["cid", "n"]).select("cid", F.posexplode("t").alias("pos", "token"))
    return each.groupBy("cid", "pos").agg(F.countDistinct("token").alias("variants"), F.min("token").alias("example")).filter("variants > 1")


@dataclass
class _Found:
    """Slot to the variable that takes its place, and what stands around it or how the value must give way."""

    variable: dict[str, str] = field(default_factory=dict)
    around: dict[str, tuple[str, str]] = field(default_factory=dict)
    change: dict[str, str] = field(default_factory=dict)


def _swap(t: Q.Term, found: _Found) -> Q.Term:
    m = SLOT.search(t.value) if t.kind in ("iri", "lit") else None
    if t.kind == "slot" or m:
        slot = t.value if t.kind == "slot" else m[1]
        found.variable.setdefault(slot, f"slot_{slot}")
        found.around.setdefault(slot, ("", "") if t.kind == "slot" else (t.value[: m.start()], t.value[m.end() :]))
        return Q.Term("var", f"slot_{slot}")
    return t


def _slot_of(e) -> str | None:
    if isinstance(e, tuple) and e[0] == "term":
        t = e[1]
        if t.kind == "slot":
            return t.value
        m = SLOT.search(t.value) if t.kind == "lit" else None
        return m[1] if m else None
    return None


def _condition(e, found: _Found):
    """The condition without what compares with a slot; None if nothing is left."""
    if e[0] == "and":
        a, b = _condition(e[1], found), _condition(e[2], found)
        return ("and", a, b) if a and b else a or b
    if e[0] == "or":
        left = [x for x in (_condition(e[1], found), _condition(e[2], found)) if x]
        return ("or", *left) if len(left) == 2 else None
    if e[0] == "cmp":
        for a, b, op in ((e[2], e[3], e[1]), (e[3], e[2], {"<": ">", ">": "<", "<=": ">=", ">=": "<="}.get(e[1], e[1]))):
            slot = _slot_of(b)
            if slot:
                lang = a[0] == "call" and a[1] == "LANG"
                v = a[1].value if a[0] == "term" else a[2][0][1].value
                found.variable.setdefault(slot, f"{v}__lang" if lang else v)
                found.change.setdefault(slot, op)
                return ("call", "BOUND", [("term", Q.Term("var", v))])
    if e[0] == "call" and e[1] == "REGEX" and _slot_of(e[2][1]):
        slot = _slot_of(e[2][1])
        found.variable.setdefault(slot, e[2][0][1].value)
        found.change.setdefault(slot, "regex:" + e[2][1][1].value)
        return ("call", "BOUND", [e[2][0]])
    return e


def _open(node, found: _Found):
    if isinstance(node, Q.Pattern):
        return Q.Pattern(_swap(node.s, found), _swap(node.p, found), _swap(node.o, found))
    if isinstance(node, Q.Group):
        kept = [c for f in node.filters if (c := _condition(f, found))]
        return Q.Group([_open(p, found) for p in node.parts], kept)
    if isinstance(node, Q.Union):
        return Q.Union([_open(b, found) for b in node.branches])
    if isinstance(node, Q.Optional_):
        return Q.Optional_(_open(node.group, found))
    return node


def _value(v: str, slot: str, found: _Found) -> Column:
    """What goes into the slot: the variable's text without what stands around the slot, moved past the bound that an
    inequality asks for so that the row it comes from is a result, or the part that a pattern tests."""
    text = F.col(v)
    before, after = found.around.get(slot, ("", ""))
    if before or after:
        whole = text.startswith(before) & text.endswith(after) if after else text.startswith(before)
        text = F.when(whole, F.substring(text, len(before) + 1, F.length(text) - len(before) - len(after)))
    op = found.change.get(slot, "=")
    if op in ("<", ">") and not v.endswith("__lang"):
        number = F.col(f"{v}__num")
        step = 1 if op == "<" else -1
        moved = F.concat(text, F.lit("~")) if op == "<" else F.substring(text, F.lit(1), F.length(text) - 1)
        return F.when(number.isNotNull(), (number + step).cast("decimal(20,2)").cast("string")).otherwise(moved)
    if op.startswith("regex:"):
        pattern = SLOT.split(op[6:])
        if pattern[0] == "/":
            return F.regexp_extract(text, r"/(\w+)([?#]|$)", 1)
        if pattern[0] == "^":
            return text
        return F.regexp_extract(text, r"(\w+)", 1)
    return text


def _asked(where: Q.Group, found: _Found) -> lower.Asked:
    read = {slot: v.removesuffix("__lang") for slot, v in found.variable.items()}
    sides = lower.filtered(where) | {v for slot, v in read.items() if slot in found.change}
    begins = {v: found.around[slot][0] for slot, v in read.items() if v == f"slot_{slot}" and slot not in found.change and found.around[slot][0]}
    return lower.Asked(lower.uses(where) + Counter(set(read.values())), sides, begins)


def auxiliary(template: str, layout: Layout, limit: int | None = LIMIT) -> DataFrame:
    """Distinct values of all slots together, each row taken from a solution of the opened query; limit of them, the same
    on every run, or all.

    Solutions that differ in nothing a slot reads are one, so that patterns which only ask whether there is an edge are
    semi-joins and optional ones that no slot or condition reads are left out."""
    q, found = Q.parse(template), _Found()
    where = _open(q.where, found)
    low = lower.Lowering(layout, asked=_asked(where, found))
    out = low.decoded(low.group(where))
    names = slots(template)
    # A slot in a branch that a solution doesn't come from is unbound there; such rows give no value.
    rows = out.df.select(*(_value(found.variable[s], s, found).alias(s) for s in names))
    rows = rows.filter(" and ".join(f"{s} is not null and {s} <> ''" for s in names)).distinct()
    return some(rows, limit) if limit is not None else rows


def variability(pool: DataFrame, least: int = LIMIT) -> DataFrame:
    """values and whether they are enough."""
    return pool.agg(F.count("*").alias("values")).withColumn("enough", F.col("values") >= least)


def _by_hash(pool: DataFrame, seed: int) -> list:
    """An order that says nothing of the values and is the same on every run."""
    return [F.xxhash64(*pool.columns, F.lit(seed)), *pool.columns]


def some(pool: DataFrame, n: int, seed: int = 41) -> DataFrame:
    """n rows in hash order."""
    return pool.orderBy(*_by_hash(pool, seed)).limit(n)


def split_pool(pool: DataFrame, warm_share: float = 0.25, seed: int = 42) -> tuple[DataFrame, DataFrame]:
    """Disjoint pools for warm-up and hot run, by hash."""
    at = F.pmod(F.xxhash64(*pool.columns, F.lit(seed)), F.lit(1000)) < int(warm_share * 1000)
    return pool.filter(at), pool.filter(~at)


def instantiate(template: str, values: dict[str, str]) -> str:
    for slot, value in values.items():
        template = template.replace("{{" + slot + "}}", value)
    if SLOT.search(template):
        raise ValueError("a slot has no value")
    return template


def draw(pool: DataFrame, n: int, seed: int = 42) -> list[dict[str, str]]:
    """n value rows in hash order, for the driver to fill in."""
    return [r.asDict() for r in some(pool, n, seed).collect()]


def verify_nonempty(template: str, pool: DataFrame, layout: Layout, n: int = 3) -> list[bool]:
    """For the first n instances, whether they return rows."""
    return [bool(lower.run(instantiate(template, v), layout).limit(1).count()) for v in draw(pool, n)]
