"""From algebra to DataFrames: every group becomes one logical plan that Catalyst optimises as a whole."""

from __future__ import annotations

from collections import Counter
from collections.abc import Callable
from dataclasses import dataclass, replace
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from logbench.plans import sparql as Q
from logbench.operators.components import closure
from logbench.plans.layouts import Layout, star_rows, star_table, term_id
from logbench.sources.mapping import LITERAL


@dataclass
class Solutions:
    """Solution mappings: a column per variable, v__num, v__lang and v__kind beside those that filters ask for."""

    df: DataFrame | None
    #: Variables bound in every row, and all variables.
    sure: set[str]
    names: list[str]
    #: Variables that still hold term numbers (encoded layout).
    coded: set[str]
    #: Whether a term at an end leaves few rows, and the same scan for some terms of its variables alone.
    few: bool = False
    narrowed: Callable[[dict[str, list]], Solutions] | None = None


#: Terms of a variable, at most, that the driver takes from a few solutions to look up the next pattern's edges by.
LOOKUPS = 1000
SIDE = {"num": "double", "lang": "string", "kind": "string"}


def columns_of(v: str) -> list[str]:
    return [v, *(f"{v}__{k}" for k in SIDE)]


def terms(t: Q.Pattern) -> tuple[str | None, str | None, str | None]:
    """What a pattern's places are bound to; None for variables."""
    return tuple(x.value if x.kind != "var" else None for x in (t.s, t.p, t.o))


def mentioned(e) -> set[str]:
    """Variables of a condition."""
    if isinstance(e, Q.Term):
        return {e.value} if e.kind == "var" else set()
    return set().union(*map(mentioned, e)) if isinstance(e, (tuple, list)) else set()


def uses(node) -> Counter:
    """How many patterns and conditions mention each variable."""
    if isinstance(node, Q.Pattern):
        return Counter(node.variables())
    if isinstance(node, Q.Group):
        return sum((uses(x) for x in node.parts), sum((Counter(mentioned(f)) for f in node.filters), Counter()))
    if isinstance(node, Q.Union):
        return sum(map(uses, node.branches), Counter())
    return uses(node.group if isinstance(node, Q.Optional_) else node.where)


def filtered(node) -> set[str]:
    """Variables that some condition mentions."""
    if isinstance(node, Q.Group):
        return set().union(*map(filtered, node.parts), *map(mentioned, node.filters))
    if isinstance(node, Q.Union):
        return set().union(*map(filtered, node.branches))
    return set() if isinstance(node, Q.Pattern) else filtered(node.group if isinstance(node, Q.Optional_) else node.where)


def conditions(filters: list) -> list:
    """Conditions that must all hold."""
    return [x for f in filters for x in (conditions(list(f[1:])) if f[0] == "and" else [f])]


@dataclass
class Asked:
    """What is asked of a query's solutions where only the distinct values of some variables are: uses() of the query and one
    more of each of these variables, those whose number, language or kind is read, and what terms of some begin with."""

    uses: Counter
    sides: set[str]
    begins: dict[str, str]


#: How patterns of a group are joined: by estimated rows (where the layout has a catalogue), as written but connected ones
#: first, or as written.
ORDERS = ("stats", "fixed", "none")


class Lowering:
    """infer: an instance of a class is one of all classes above it too. asked: solutions may be left out and variables too,
    as long as the distinct values asked for stay the same."""

    def __init__(self, layout: Layout, order: str = "stats", infer: bool = False, asked: Asked | None = None):
        if order not in ORDERS:
            raise ValueError(f"no order: {order}")
        self.layout, self.order, self.infer = layout, "fixed" if order == "stats" and not layout.counted else order, infer
        self._above: DataFrame | None = None
        self.asked = asked

    # Patterns

    def domains(self, some: list[Q.Pattern]) -> dict[str, set[str]]:
        """Where the layout knows it, the domains that all patterns leave to each variable at an end of an edge."""
        out: dict[str, set[str]] = {}
        if hasattr(self.layout, "domains"):
            for t in some:
                for x, found in zip((t.s, t.o), self.layout.domains(*terms(t)), strict=True):
                    if x.kind == "var":
                        out[x.value] = out.get(x.value, found) & found
        for v, begin in (self.asked.begins if self.asked else {}).items():
            if v in out:
                out[v] = {d for d in out[v] if d == LITERAL or d.startswith(begin) or begin.startswith(d)}
        return out

    def begun(self, a: Solutions, domains: dict[str, set[str]]) -> Solutions:
        """The rows whose terms begin as asked, where their domain doesn't say so."""
        df = a.df
        for v, begin in (self.asked.begins if self.asked else {}).items():
            if v in a.names and v not in a.coded and domains.get(v) != {begin}:
                df = df.filter(F.col(v).startswith(begin))
        return replace(a, df=df)

    def ends(self, t: Q.Pattern, domains: dict[str, set[str]] | None) -> list[set[str] | None]:
        """What domains leaves to a pattern's subject and object; None for terms."""
        return [domains.get(x.value) if domains and x.kind == "var" else None for x in (t.s, t.o)]

    def scan(self, t: Q.Pattern, domains: dict[str, set[str]] | None = None, known: dict[str, list] | None = None) -> Solutions:
        """A pattern's solutions; known: terms that some of its variables are among."""
        if any(x.kind == "slot" for x in (t.s, t.p, t.o)):
            raise Q.QueryError("a slot is not filled")
        ends = self.ends(t, domains)
        if self.infer and t.p.kind == "iri" and t.p.value == "type":
            rows = self.inferred(*terms(t))
        elif hasattr(self.layout, "domains"):
            rows = self.layout.bound(*terms(t), *ends, *((known or {}).get(x.value) if x.kind == "var" else None for x in (t.s, t.o)))
        else:
            rows = self.layout.bound(*terms(t))
        if t.o.kind == "lit" and not t.o.number:
            rows = rows.filter(F.col("o_kind") == "lit")
            if t.o.lang:
                rows = rows.filter(F.col("o_lang") == t.o.lang)
        places: dict[str, list[str]] = {}
        for c, x in (("s", t.s), ("p", t.p), ("o", t.o)):
            if x.kind == "var":
                places.setdefault(x.value, []).append(c)
        out = []
        for v, at in places.items():
            for other in at[1:]:
                rows = rows.filter(F.col(at[0]) == F.col(other))
            out.append(F.col(at[-1]).alias(v))
            out += [(F.col(f"o_{k}") if at[-1] == "o" else F.lit("iri" if k == "kind" else None)).cast(kind).alias(f"{v}__{k}") for k, kind in SIDE.items()]
        coded = {v for v, at in places.items() if at[-1] != "p"} if self.layout.dictionary is not None else set()
        df = rows.select(*out) if out else rows.select(F.lit(1).alias("__one"))
        for v, among in (known or {}).items():
            df = df.filter(F.col(v).isin(among))
        # A class is no sign of few rows.
        few = (t.s.kind != "var" or t.o.kind != "var") and not (t.p.kind == "iri" and t.p.value == "type")
        return Solutions(df, set(places), list(places), coded, few, lambda known: self.scan(t, domains, known))

    def inferred(self, s: str | None, p: str, o: str | None) -> DataFrame:
        """Edges to classes and to those above them; the taxonomy's closure has a row for each class and one above."""
        if self._above is None:
            self._above = closure(self.layout.bound(None, "subClassOf", None).select(F.col("s").alias("c"), F.col("o").alias("super")))
        rows, above = self.layout.bound(s, p, None), self._above
        if o is not None:
            term = term_id(F.lit(o)) if self.layout.dictionary is not None else F.lit(o)
            rows, above = rows.filter((F.col("o") == term) | F.col("o").isin([r["c"] for r in above.filter(F.col("super") == term).select("c").collect()])), above.filter(F.col("super") == term)
        up = rows.join(F.broadcast(above), F.col("o") == F.col("c")).withColumn("o", F.col("super")).select(*rows.columns)
        out = rows.unionByName(up).dropDuplicates(["s", "p", "o"])
        return out if o is None else out.filter(F.col("o") == term)

    def star(self, some: list[Q.Pattern]) -> Solutions | None:
        """Patterns about one variable subject with known, distinct predicates of one star table, in one scan."""
        predicates = [t.p.value for t in some]
        if self.layout.name != "wide" or len(set(predicates)) < len(predicates) or any(t.p.kind != "iri" for t in some):
            return None
        objects = [t.o.value for t in some if t.o.kind == "var"]
        name = star_table(predicates)
        if name is None or len(set(objects)) < len(objects) or some[0].s.value in objects:
            return None
        s = some[0].s
        rows = star_rows(self.layout, name, predicates, s.value if s.kind != "var" else None, {k: t.o.value for k, t in enumerate(some) if t.o.kind != "var"})
        out: list[Column] = []
        if s.kind == "var":
            out += [F.col("s").alias(s.value), *(F.lit("iri" if k == "kind" else None).cast(t).alias(f"{s.value}__{k}") for k, t in SIDE.items())]
        for k, t in enumerate(some):
            if t.o.kind == "var":
                out += [F.col(f"o{k}").alias(t.o.value), *(F.col(f"o{k}_{c}").alias(f"{t.o.value}__{c}") for c in SIDE)]
        names = ([s.value] if s.kind == "var" else []) + objects
        return Solutions(rows.select(*out) if out else rows.select(F.lit(1).alias("__one")), set(names), names, set())

    def weight(self, t: Q.Pattern, domains: dict[str, set[str]] | None = None) -> float:
        """Estimated rows of a pattern from the catalogue."""
        n, s, o = self.layout.counts(*terms(t), *self.ends(t, domains))
        return n / (max(1, s) if t.s.kind != "var" else 1) / (max(1, o) if t.o.kind != "var" else 1)

    def ordered(self, some: list[Q.Pattern], domains: dict[str, set[str]] | None = None) -> list[Q.Pattern]:
        """Greedy: least estimate first, then always a pattern that shares a variable if there is one."""
        if self.order != "stats" or len(some) < 2:
            return list(some)
        rest, out, seen = list(some), [], set()
        while rest:
            joined = [t for t in rest if seen & set(t.variables())] or rest
            best = min(joined, key=lambda t: self.weight(t, domains))
            rest.remove(best)
            out.append(best)
            seen |= set(best.variables())
        return out

    def implied(self, some: list[Q.Pattern]) -> list[Q.Pattern]:
        """Patterns that ask for something: one that another is a case of, with variables that nothing else mentions, does not."""
        some = list(some)
        for t in list(some):
            for other in some:
                mapped: dict[str, Q.Term] = {}
                pairs = zip((t.s, t.p, t.o), (other.s, other.p, other.o), strict=True)
                if other is not t and all(x == y or x.kind == "var" and self.asked.uses[x.value] == 1 and mapped.setdefault(x.value, y) == y for x, y in pairs):
                    some = [x for x in some if x is not t]
                    self.asked.uses.subtract(t.variables())
                    break
        return some

    def reduced(self, some: list[Q.Pattern], parts: list[Solutions], filters: list) -> list[Solutions]:
        """Parts of which some only say whether a row of another counts: these become semi-joins, or keep the one row of a key
        that an inequality is sooner true of than of all others."""
        inside = Counter(v for t in some for v in t.variables())

        def outside(v: str) -> bool:
            return self.asked.uses[v] > inside[v]

        def kept(p: Solutions) -> list[str]:
            return [v for v in p.names if outside(v) or any(v in q.names for q in parts if q is not p)]

        def ear(p: Solutions) -> Solutions | None:
            keys = kept(p)
            if not keys or any(outside(v) and v in self.asked.sides for v in keys):
                return None
            return next((q for q in parts if q is not p and all(v in q.names and (v in q.coded) == (v in p.coded) for v in keys)), None)

        parts = list(parts)
        while found := next(((p, q) for p in parts if (q := ear(p))), None):
            p, q = found
            keys = kept(p)
            right = p.df.select(*(F.col(v).alias(f"r__{v}") for v in keys))
            test = reduce(lambda x, y: x & y, (F.col(v) == F.col(f"r__{v}") for v in keys))
            semi = Solutions(q.df.join(right, test, "left_semi"), q.sure, q.names, q.coded, q.few)
            parts = [semi if x is q else x for x in parts if x is not p]
        for k, p in enumerate(parts):
            for e in conditions(filters):
                if len(parts) > 1 and e[0] == "cmp" and e[1] in ("<", ">", "<=", ">="):
                    for y, x, most in ((e[2], e[3], ">" in e[1]), (e[3], e[2], "<" in e[1])):
                        v = next(iter(mentioned(y)), None)
                        keys = [n for n in kept(p) if n != v]
                        if y[0] == x[0] == "term" and v in p.names and mentioned(x) and not mentioned(x) & set(p.names) and v not in p.coded and self.asked.uses[v] == inside[v] + 1 and not any(v in q.names for q in parts if q is not p) and keys and not any(outside(n) and n in self.asked.sides for n in keys):
                            parts[k] = self.foremost(p, keys, v, most)
        return parts

    def foremost(self, p: Solutions, keys: list[str], v: str, most: bool) -> Solutions:
        """Of each key the row of the greatest (most) or least number, and that of the greatest or least text that is none."""
        row, by = F.struct(*(c for n in (*keys, v) for c in columns_of(n))), F.max_by if most else F.min_by
        text = F.col(f"{v}__num").isNull()
        best = p.df.groupBy(*(F.col(n).alias(f"k__{n}") for n in keys)).agg(by(row, F.col(f"{v}__num")).alias("a"), by(F.when(text, row), F.when(text, F.col(v))).alias("b"))
        rows = best.select(F.explode(F.array("a", "b")).alias("x")).filter("x is not null").select("x.*")
        return Solutions(rows, {*keys, v}, [*keys, v], p.coded & set(keys))

    def bgp(self, some: list[Q.Pattern], filters: list = ()) -> Solutions:
        parts: list[Solutions] = []
        some = self.implied(some) if self.asked else some
        known_ends = self.domains(some)
        if self.layout.name == "wide":
            by_subject: dict[Q.Term, list[Q.Pattern]] = {}
            for t in some:
                by_subject.setdefault(t.s, []).append(t)
            for group in by_subject.values():
                known = [t for t in group if t.p.kind == "iri" and star_table([t.p.value])]
                by_table: dict[str, list[Q.Pattern]] = {}
                for t in known:
                    by_table.setdefault(star_table([t.p.value]), []).append(t)
                for same in by_table.values():
                    merged = self.star(same)
                    parts += [merged] if merged else [self.star([t]) or self.scan(t, known_ends) for t in same]
                parts += [self.scan(t, known_ends) for t in group if t not in known]
        else:
            parts = [self.scan(t, known_ends) for t in self.ordered(some, known_ends)]
        return self.connected(self.reduced(some, [self.begun(p, known_ends) for p in parts], filters) if self.asked else parts)

    def connected(self, parts: list[Solutions]) -> Solutions:
        """Join all, preferring parts that share a variable with what is there, but as written with order none."""
        out, rest = parts[0], parts[1:]
        while rest:
            nxt = rest[0] if self.order == "none" else next((x for x in rest if set(x.names) & set(out.names)), rest[0])
            rest.remove(nxt)
            out = self.join(out, self.looked_up(out, nxt))
        return out

    def looked_up(self, few: Solutions, other: Solutions) -> Solutions:
        """The other side of a join with a few solutions: just the edges of their terms, so that no join moves the rest."""
        shared = [v for v in other.names if v in few.names and v in few.sure and (v in few.coded) == (v in other.coded)]
        if not few.few or not shared or other.narrowed is None:
            return other
        rows = few.df.select(*shared).limit(LOOKUPS + 1).collect()
        if len(rows) > LOOKUPS:
            return other
        return other.narrowed({v: sorted({r[v] for r in rows}) for v in shared})

    # Joins of solutions

    def join(self, a: Solutions, b: Solutions, left: bool = False, condition=None) -> Solutions:
        """Compatible solutions: shared variables are equal or unbound on a side. left keeps unmatched rows of a."""
        shared = [v for v in b.names if v in a.names]
        names = a.names + [v for v in b.names if v not in a.names]
        if a.coded != b.coded and (a.coded ^ b.coded) & set(shared):
            a, b = self.decoded(a, (a.coded ^ b.coded) & set(shared)), self.decoded(b, (a.coded ^ b.coded) & set(shared))
        right = b.df.drop("__one") if "__one" in b.df.columns and "__one" in a.df.columns else b.df
        if "__one" in b.df.columns and not right.columns:
            right = b.df.withColumnRenamed("__one", "__two")
        renamed = right.select(*(F.col(c).alias(f"r__{c}") if c.split("__")[0] in shared and c.split("__")[0] else F.col(c) for c in right.columns))
        test = F.lit(True)
        for v in shared:
            same = F.col(v) == F.col(f"r__{v}")
            test = test & (same if v in a.sure and v in b.sure else same | F.col(v).isNull() | F.col(f"r__{v}").isNull())
        loose = [v for v in shared if not (v in a.sure and v in b.sure)]

        def merged(df: DataFrame) -> DataFrame:
            out = []
            for v in names:
                for c in columns_of(v):
                    out.append(F.coalesce(F.col(c), F.col(f"r__{c}")).alias(c) if v in shared else F.col(c))
            return df.select(*out) if out else df.select(F.lit(1).alias("__one"))

        if condition is not None:
            # The condition sees both sides' variables; shared ones are equal, so the left's columns stand for them.
            test = test & F.coalesce(self.truth(condition, set(names)), F.lit(False))
        if left:
            return Solutions(merged(a.df.join(renamed, test, "left")), set(a.sure), names, a.coded | b.coded)
        if loose:
            # Rows with every loose variable bound on both sides meet by equality alone; only the rest need the wider test.
            def whole(side: str) -> Column:
                return reduce(lambda x, y: x & y, (F.col(f"{side}{v}").isNotNull() for v in loose))

            tight = reduce(lambda x, y: x & y, (F.col(v) == F.col(f"r__{v}") for v in shared))
            wide = test
            both = a.df.filter(whole("")).join(renamed.filter(whole("r__")), tight)
            some = a.df.filter(~whole("")).join(renamed, wide).unionByName(a.df.filter(whole("")).join(renamed.filter(~whole("r__")), wide))
            return Solutions(merged(both.unionByName(some)), a.sure | b.sure, names, a.coded | b.coded)
        return Solutions(merged(a.df.join(renamed, test) if shared or condition is not None else a.df.crossJoin(renamed)), a.sure | b.sure, names, a.coded | b.coded, a.few)

    def decoded(self, a: Solutions, which: set[str] | None = None) -> Solutions:
        """Term numbers to terms, by a join with the dictionary for each variable."""
        df = a.df
        for v in sorted(a.coded & (which if which is not None else a.coded)):
            terms = self.layout.dictionary.select(F.col("id").alias("__id"), F.col("term").alias("__term"))
            df = df.join(terms, F.col(v) == F.col("__id"), "left").withColumn(v, F.col("__term")).drop("__id", "__term")
        return Solutions(df, a.sure, a.names, a.coded - (which if which is not None else a.coded), a.few)

    # Groups

    def group(self, g: Q.Group) -> Solutions:
        out: Solutions | None = None
        run: list[Q.Pattern] = []

        def meet(x: Solutions) -> None:
            nonlocal out
            out = x if out is None else self.join(out, x)

        def flush() -> None:
            nonlocal run
            if run:
                meet(self.bgp(run, g.filters))
                run = []

        # Patterns of a group that no OPTIONAL stands between form one basic pattern.
        for part in g.parts:
            if isinstance(part, Q.Pattern):
                run.append(part)
                continue
            if isinstance(part, Q.Optional_):
                flush()
                if self.asked and out is not None and all(v in out.sure or self.asked.uses[v] == n for v, n in uses(part).items()):
                    # Nothing else reads what it may add.
                    self.asked.uses.subtract(uses(part))
                    continue
                inner = Q.Group(part.group.parts, [])
                right = self.group(inner)
                base = out or Solutions(right.df.sparkSession.range(1).select(F.lit(1).alias("__one")), set(), [], set())
                condition = reduce(lambda x, y: ("and", x, y), part.group.filters) if part.group.filters else None
                if condition is not None:
                    base, right = self.for_filter(base, [condition]), self.for_filter(right, [condition])
                out = self.join(base, right, left=True, condition=condition)
            elif isinstance(part, Q.Union):
                flush()
                meet(self.union([self.branch(part, b) for b in part.branches]))
            elif isinstance(part, Q.Query):
                flush()
                meet(self.select(part))
            else:
                flush()
                meet(self.group(part))
        flush()
        if out is None:
            raise Q.QueryError("an empty group")
        if g.filters:
            out = self.for_filter(out, g.filters)
            for f in g.filters:
                out = Solutions(out.df.filter(F.coalesce(self.truth(f, set(out.names)), F.lit(False))), out.sure, out.names, out.coded)
        return out

    def branch(self, of: Q.Union, b: Q.Group) -> Solutions:
        """A branch's solutions; what its siblings mention is nothing to it."""
        if not self.asked:
            return self.group(b)
        whole = self.asked
        self.asked = replace(whole, uses=whole.uses - sum((uses(x) for x in of.branches if x is not b), Counter()))
        out = self.group(b)
        self.asked = whole
        return out

    def union(self, parts: list[Solutions]) -> Solutions:
        coded = set.union(*(p.coded for p in parts))
        mixed = {v for v in coded for p in parts if v in p.names and v not in p.coded}
        parts = [self.decoded(p, mixed) for p in parts]
        names = list(dict.fromkeys(v for p in parts for v in p.names))
        df = reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), (p.df for p in parts))
        return Solutions(df, set.intersection(*(p.sure for p in parts)), names, coded - mixed)

    def for_filter(self, a: Solutions, filters: list) -> Solutions:
        """Decode variables whose lexical form a filter reads."""
        used: set[str] = set()

        def walk(e) -> None:
            if isinstance(e, tuple):
                if e[0] == "term" and e[1].kind == "var":
                    used.add(e[1].value)
                for x in e[1:]:
                    walk(x)
            elif isinstance(e, list):
                for x in e:
                    walk(x)

        for f in filters:
            walk(f)
        return self.decoded(a, used & a.coded) if used & a.coded else a

    # Filters: null is an error, which a filter takes as no match and OR may still save.

    def truth(self, e, names: set[str]) -> Column:
        kind = e[0]
        if kind == "or":
            return self.truth(e[1], names) | self.truth(e[2], names)
        if kind == "and":
            return self.truth(e[1], names) & self.truth(e[2], names)
        if kind == "not":
            return ~self.truth(e[1], names)
        if kind == "bool":
            return F.lit(e[1])
        if kind == "in":
            return reduce(lambda x, y: x | y, (self.compare("=", e[1], x, names) for x in e[2]))
        if kind == "cmp":
            return self.compare(e[1], e[2], e[3], names)
        if kind == "call":
            args = e[2]
            if e[1] == "BOUND":
                v = args[0][1].value
                return F.col(v).isNotNull() if v in names else F.lit(False)
            if e[1] in ("ISIRI", "ISLITERAL", "ISBLANK"):
                v = args[0][1].value
                want = {"ISIRI": "iri", "ISLITERAL": "lit", "ISBLANK": "bnode"}[e[1]]
                return F.col(f"{v}__kind") == want if v in names else F.lit(None).cast("boolean")
            text = self.text(args[0], names)
            if e[1] == "REGEX":
                flags = args[2][1].value if len(args) > 2 else ""
                return text.rlike((f"(?{flags})" if flags else "") + args[1][1].value)
            other = self.text(args[1], names) if len(args) > 1 else None
            if e[1] == "LANGMATCHES":
                return F.when(other == "*", text != "").otherwise((F.lower(text) == F.lower(other)) | F.lower(text).startswith(F.concat(F.lower(other), F.lit("-"))))
            if e[1] == "CONTAINS":
                return F.contains(text, other)
            if e[1] == "STRSTARTS":
                return F.startswith(text, other)
        raise Q.QueryError(f"no condition: {e}")

    def text(self, e, names: set[str]) -> Column:
        null = F.lit(None).cast("string")
        if e[0] == "call":
            inner = e[2][0]
            if e[1] == "LANG":
                v = inner[1].value
                return F.when(F.col(f"{v}__kind") == "lit", F.coalesce(F.col(f"{v}__lang"), F.lit(""))) if v in names else null
            if e[1] == "STR":
                return self.text(inner, names)
            if e[1] == "LCASE":
                return F.lower(self.text(inner, names))
            if e[1] == "STRLEN":
                return F.length(self.text(inner, names)).cast("string")
        if e[0] == "term":
            t = e[1]
            if t.kind == "var":
                return F.col(t.value) if t.value in names else null
            return F.lit(t.value)
        raise Q.QueryError(f"no value: {e}")

    def number(self, e, names: set[str]) -> Column | None:
        if e[0] == "term":
            t = e[1]
            if t.kind == "var":
                return F.col(f"{t.value}__num") if t.value in names else F.lit(None).cast("double")
            return F.lit(float(t.value)) if t.number else None
        if e[0] == "call" and e[1] == "STRLEN":
            return F.length(self.text(e[2][0], names)).cast("double")
        return None

    def compare(self, op: str, a, b, names: set[str]) -> Column:
        act = {"=": lambda x, y: x == y, "!=": lambda x, y: x != y, "<": lambda x, y: x < y, "<=": lambda x, y: x <= y, ">": lambda x, y: x > y, ">=": lambda x, y: x >= y}[op]
        x, y = self.number(a, names), self.number(b, names)
        fixed = [e[0] == "term" and e[1].kind == "lit" and e[1].number or e[0] == "call" and e[1] == "STRLEN" for e in (a, b)]
        if any(fixed):
            # A number on one side: what has no number on the other is an error.
            return act(x, y) if x is not None and y is not None else F.lit(None).cast("boolean")
        text = act(self.text(a, names), self.text(b, names))
        if x is None or y is None:
            return text
        return F.when(x.isNotNull() & y.isNotNull(), act(x, y)).when(x.isNull() & y.isNull(), text)

    # Queries

    def select(self, q: Q.Query) -> Solutions:
        # Solutions of a query within a query are counted and cut, so all are needed.
        whole, self.asked = self.asked, None
        out = self.group(q.where)
        self.asked = whole
        if q.aggregates:
            out = self.aggregate(q, self.decoded(out))
        names = q.select or out.names
        missing = [v for v in names if v not in out.names]
        df = out.df
        for v in missing:
            for c, kind in zip(columns_of(v), ("string", *SIDE.values()), strict=True):
                df = df.withColumn(c, F.lit(None).cast(kind))
        df = df.select(*(c for v in names for c in columns_of(v)))
        if q.distinct:
            df = df.dropDuplicates(names)
        if q.order_by:
            out2 = self.decoded(Solutions(df, out.sure, names, out.coded & set(names)))
            df, coded = out2.df, set()
            keys = [k for v, down in q.order_by for k in ((F.col(f"{v}__num").desc(), F.col(v).desc()) if down else (F.col(f"{v}__num").asc(), F.col(v).asc()))]
            df = df.orderBy(*keys)
        else:
            coded = out.coded & set(names)
        if q.offset:
            df = df.offset(q.offset)
        if q.limit is not None:
            df = df.limit(q.limit)
        return Solutions(df, out.sure & set(names), names, coded)

    def aggregate(self, q: Q.Query, a: Solutions) -> Solutions:
        made = []
        for name, (function, over, distinct) in q.aggregates.items():
            if function == "COUNT":
                c = F.count("*") if over is None else F.countDistinct(over) if distinct else F.count(over)
            else:
                c = {"SUM": F.sum, "AVG": F.avg, "MIN": F.min, "MAX": F.max}[function](f"{over}__num")
            made.append(c.cast("double").alias(f"{name}__num"))
        grouped = a.df.groupBy(*q.group_by, *(f"{v}__{k}" for v in q.group_by for k in SIDE)).agg(*made)
        for name in q.aggregates:
            grouped = grouped.withColumn(name, F.col(f"{name}__num").cast("string")).withColumn(f"{name}__lang", F.lit(None).cast("string")).withColumn(f"{name}__kind", F.lit("lit"))
        return Solutions(grouped, set(q.group_by) | set(q.aggregates), q.group_by + list(q.aggregates), set())


def run(text: str | Q.Query, layout: Layout, order: str = "stats", numbers: tuple[str, ...] = (), infer: bool = False) -> DataFrame:
    """Solutions of a query as strings, null for unbound; variables in numbers come as doubles."""
    q = Q.parse(text) if isinstance(text, str) else text
    low = Lowering(layout, order, infer)
    out = low.decoded(low.select(q))
    return out.df.select(*((F.col(f"{v}__num") if v in numbers else F.col(v)).alias(v) for v in out.names))
