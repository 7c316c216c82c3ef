"""How each table becomes triples. Expressions are SQL that Spark and DuckDB read alike."""

from __future__ import annotations

import re
from dataclasses import dataclass, field


@dataclass(frozen=True)
class Prop:
    """A property of the table's subject: predicate, kind of the object (iri, bnode, lit), its lexical form."""

    pred: str
    kind: str
    value: str
    dtype: str | None = None
    lang: str | None = None
    num: str | None = None
    ts: str | None = None
    #: Subject other than the table's own, for facts about linked resources; such facts repeat and are made distinct.
    subject: str | None = None
    #: value is an array; each element is an object.
    many: bool = False


@dataclass(frozen=True)
class Rule:
    subject: str
    #: Classes of the subject: lexical forms without the class/ prefix.
    classes: tuple[str, ...]
    props: tuple[Prop, ...] = field(default_factory=tuple)


def iri(kind: str, key: str) -> str:
    return f"concat('{kind}/', cast({key} as string))"


def link(pred: str, kind: str, key: str) -> Prop:
    return Prop(pred, "iri", iri(kind, key))


def text(pred: str, column: str, lang: str | None = None) -> Prop:
    return Prop(pred, "lit", f"cast({column} as string)", None if lang else "string", lang)


def whole(pred: str, column: str) -> Prop:
    return Prop(pred, "lit", f"cast({column} as string)", "integer", num=f"cast({column} as double)")


def money(pred: str, column: str) -> Prop:
    return Prop(pred, "lit", f"cast(cast({column} as decimal(18,2)) as string)", "decimal", num=f"cast({column} as double)")


def day(pred: str, column: str) -> Prop:
    return Prop(pred, "lit", f"cast(cast({column} as date) as string)", "date", ts=column)


LINE = "concat('line/', cast(l_orderkey as string), '-', cast(l_partkey as string), '-', cast(l_suppkey as string), '-', cast(l_linenumber as string), '-', replace(cast(cast(l_shipdate as date) as string), '-', ''))"
HOST = "concat('host/', regexp_extract(url, '^[a-z]+://([^/]+)', 1))"
PAGE_LANG = "regexp_extract(html, '<html lang=\"([a-z]+)\"', 1)"

TABLE_MAP: dict[str, Rule] = {
    "region": Rule(iri("region", "r_regionkey"), ("'Region'",), (text("name", "r_name"),)),
    "nation": Rule(iri("nation", "n_nationkey"), ("'Nation'",), (link("region", "region", "n_regionkey"), text("name", "n_name"))),
    "customer": Rule(
        iri("customer", "c_custkey"), ("'Party'", "'Customer'", "concat('Segment/', c_mktsegment)"),
        (link("nation", "nation", "c_nationkey"), text("name", "c_name"), money("balance", "c_acctbal")),
    ),
    "supplier": Rule(iri("supplier", "s_suppkey"), ("'Party'", "'Supplier'"), (link("basedIn", "nation", "s_nationkey"), text("name", "s_name"), money("credit", "s_acctbal"))),
    "part": Rule(
        iri("part", "p_partkey"), ("'Part'", "concat('Type/', p_type)", "concat('Brand/', replace(p_brand, '#', ''))"),
        (text("name", "p_name"), whole("size", "p_size"), money("price", "p_retailprice")),
    ),
    "orders": Rule(
        iri("order", "o_orderkey"), ("'Order'", "concat('Status/', o_orderstatus)", "concat('Priority/', substr(o_orderpriority, 1, 1))"),
        (link("customer", "customer", "o_custkey"), money("total", "o_totalprice"), day("ordered", "o_orderdate")),
    ),
    "lineitem": Rule(
        LINE, ("'Line'", "concat('Flag/', l_returnflag, l_linestatus)"),
        (link("inOrder", "order", "l_orderkey"), link("ofPart", "part", "l_partkey"), link("bySupplier", "supplier", "l_suppkey"), money("quantity", "l_quantity"), money("extended", "l_extendedprice"), money("discount", "l_discount"), money("tax", "l_tax"), day("shipped", "l_shipdate")),
    ),
    "events": Rule(
        iri("event", "event_id"), ("'Event'", "concat('Action/', event_type)"),
        (
            link("user", "user", "user_id"), Prop("type", "iri", "'class/User'", subject=iri("user", "user_id")), Prop("at", "lit", "cast(ts as string)", "dateTime", ts="ts"), money("value", "value"),
            Prop("props", "bnode", "concat('_:e', cast(event_id as string))"), Prop("k", "lit", "regexp_extract(props, '\"k\": *([0-9]+)', 1)", "integer", num="cast(regexp_extract(props, '\"k\": *([0-9]+)', 1) as double)", subject="concat('_:e', cast(event_id as string))"),
        ),
    ),
    "documents": Rule(
        iri("doc", "doc_id"), ("'Document'", "concat('Language/', lang)"),
        (link("source", "source", "source"), Prop("type", "iri", "'class/Source'", subject=iri("source", "source")), text("text", "text", "lang"), whole("chars", "n_chars")),
    ),
    "labels": Rule(iri("doc", "doc_id"), (), (whole("quality", "quality"), whole("toxic", "toxic"))),
    "pages": Rule(
        iri("page", "page_id"), ("'Page'",),
        (
            Prop("host", "iri", HOST), Prop("type", "iri", "'class/Host'", subject=HOST), text("url", "url"), text("title", "regexp_extract(html, '<title>([^<]*)</title>', 1)", PAGE_LANG),
            Prop("href", "iri", "regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)", many=True),
        ),
    ),
    "conversations": Rule(
        "concat('turn/', cast(conv_id as string), '-', cast(turn as string))", ("'Turn'", "concat('Role/', role)"),
        (link("conversation", "conv", "conv_id"), Prop("type", "iri", "'class/Conversation'", subject=iri("conv", "conv_id")), text("text", "text")),
    ),
    "benchmark": Rule(iri("item", "item_id"), ("'BenchItem'",), (text("text", "text"),)),
    "embeddings": Rule(iri("vec", "vec_id"), ("'Vector'", "concat('Label/', cast(label as string))"), ()),
}

#: (prefix of a subclass or its name, superclass): taxonomy of the graph.
TAXONOMY = (
    ("Customer", "Party"), ("Supplier", "Party"), ("Segment/", "Customer"), ("Type/", "Part"), ("Brand/", "Part"), ("Status/", "Order"), ("Priority/", "Order"),
    ("Flag/", "Line"), ("Action/", "Event"), ("Language/", "Document"), ("Role/", "Turn"), ("Label/", "Vector"),
)

COLUMNS = ("s", "p", "o", "o_kind", "o_dtype", "o_lang", "o_num", "o_ts")
#: Column types of the columns above, as Spark and DuckDB name them.
TYPES = {"s": "string", "p": "string", "o": "string", "o_kind": "string", "o_dtype": "string", "o_lang": "string", "o_num": "double", "o_ts": ("timestamp_ntz", "timestamp")}


def facts(table: str) -> list[Prop]:
    """Class and property facts of one row of a table."""
    rule = TABLE_MAP[table]
    return [Prop("type", "iri", f"concat('class/', {c})") for c in rule.classes] + list(rule.props)


@dataclass(frozen=True)
class Form:
    """What is known of the terms that an expression gives: how they begin, and that nothing (fixed) or a column follows."""

    prefix: str
    column: str | None = None
    fixed: bool = False


def _arguments(inside: str) -> list[str]:
    """Arguments of a call: the text between its brackets, cut at commas that are in no bracket or literal."""
    out, depth, quoted = [""], 0, False
    for c in inside:
        quoted ^= c == "'"
        depth += 0 if quoted else (c == "(") - (c == ")")
        if c == "," and not depth and not quoted:
            out.append("")
        else:
            out[-1] += c
    return [a.strip() for a in out]


def form(expression: str) -> Form:
    """Form of a concatenation of literals and one column in the end; of anything else, no more than its beginning."""
    if re.fullmatch(r"'[^']*'", expression):
        return Form(expression[1:-1], fixed=True)
    plain = re.fullmatch(r"cast\((\w+) as string\)|([a-z]\w*)", expression)
    if plain and (plain[1] or plain[2]) != "null":
        return Form("", plain[1] or plain[2])
    if expression.startswith("concat("):
        first, *rest = _arguments(expression[7:-1])
        begin = form(first)
        if begin.fixed and len(rest) == 1:
            end = form(rest[0])
            return Form(begin.prefix + end.prefix, end.column, end.fixed)
        return Form(begin.prefix if begin.fixed else "")
    return Form("")


#: Domain of all literals.
LITERAL = "lit"


def domain(p: Prop, expression: str, kind: str) -> str:
    """Terms of different domains are never equal: literals, or resources whose names begin with this."""
    if kind == "lit":
        return LITERAL
    name = "path/" if p.many else form(expression).prefix
    return name[: name.index("/") + 1] if "/" in name else name
