"""Standing profiles: an XPath subset, its tree, its chains and its sequences; and the parametric profile sets."""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twigsieve.operators.trees import leaf_paths
from twigsieve.runtime import ship_package


class ProfileError(ValueError):
    def __init__(self, text: str, at: int, what: str):
        super().__init__(f"{what} at {at} in {text!r}")
        self.at = at


@dataclass
class Step:
    """One element step: axis to its parent step ('/' or '//'), conditions on its values, and its child steps."""

    axis: str
    label: str
    tests: list[tuple[str, str, str]] = field(default_factory=list)  # (attribute or 'text()', operator, value); operator '' asks for presence
    children: list["Step"] = field(default_factory=list)


TOKEN = re.compile(r"\s*(//|/|\[|\]|@|!=|<=|>=|=|<|>|\*|text\(\)|and\b|\"[^\"]*\"|'[^']*'|-?\d+(?:\.\d+)?(?![\w.-])|[^\W\d][\w.-]*|\w[\w.-]*)")
COMPARE = ("=", "!=", "<", "<=", ">", ">=")


def parse(text: str) -> Step:
    """The profile's tree; its axis is '/' if the first step must be the document's root."""
    tokens, at = [], 0
    while at < len(text.rstrip()):
        m = TOKEN.match(text, at)
        if not m:
            raise ProfileError(text, at, "unsupported syntax")
        tokens.append((m[1], m.start(1)))
        at = m.end()
    tokens.append(("", len(text)))
    pos = 0

    def look() -> str:
        return tokens[pos][0]

    def take(*wanted: str) -> str:
        nonlocal pos
        t, where = tokens[pos]
        if wanted and t not in wanted:
            raise ProfileError(text, where, f"expected {' or '.join(wanted)}")
        pos += 1
        return t

    def name() -> str:
        t, where = tokens[pos]
        if not (t == "*" or re.fullmatch(r"\w[\w.-]*", t)) or t == "and":
            raise ProfileError(text, where, "expected a name")
        return take()

    def steps(axis: str) -> tuple[Step, Step]:
        first = last = step(axis)
        while look() in ("/", "//"):
            a = take()
            if look() in ("@", "text()"):
                test(last)
                return first, last
            nxt = step(a)
            last.children.append(nxt)
            last = nxt
        return first, last

    def test(owner: Step) -> None:
        what = take("@", "text()")
        what = name() if what == "@" else what
        op, value = "", ""
        if look() in COMPARE:
            op, value = take(), take().strip("\"'")
        owner.tests.append((what, op, value))

    def step(axis: str) -> Step:
        s = Step(axis, name())
        while look() == "[":
            take("[")
            while True:
                if look() in ("@", "text()"):
                    test(s)
                else:
                    a = "/"
                    if look() in ("/", "//"):
                        a = take()
                    first, last = steps(a)
                    s.children.append(first)
                    if look() in COMPARE:
                        last.tests.append(("text()", take(), take().strip("\"'")))
                if look() != "and":
                    break
                take("and")
            take("]")
        return s

    axis = take("/", "//") if look() in ("/", "//") else "//"
    root, _ = steps(axis)
    take("")
    return root


def chains(root: Step) -> list[list[tuple[str, str]]]:
    """Root-to-leaf label chains, top down, as (axis, label)."""
    out = []

    def go(s: Step, above: list[tuple[str, str]]) -> None:
        here = [*above, (s.axis, s.label)]
        if not s.children:
            out.append(here)
        for c in s.children:
            go(c, here)

    go(root, [])
    return out


def twig_sequence(root: Step) -> list[str]:
    """Labelled Pruefer sequence of the whole profile tree, every edge taken as parent-child."""
    out: list[str] = []

    def go(s: Step, parent: Step | None) -> None:
        for c in s.children:
            go(c, s)
        if not s.children:
            out.append(s.label)
        if parent is not None:
            out.append(parent.label)

    go(root, None)
    return out


def plain(root: Step) -> bool:
    """Is the twig encoding safe under ordered semantics: no '//' and no '*' below a branch?"""

    def under(s: Step, branched: bool) -> bool:
        if s.label == "*" or (branched and s.axis == "//"):
            return False
        return all(under(c, branched or len(s.children) > 1) for c in s.children)

    return under(root, False)


def sequences(root: Step, encoding: str = "chains") -> list[list[str]]:
    """The label sequences a document's sequence must hold: one per chain (leaf first), or the twig's.

    A '*' can be any label, so it is left out of a chain: what is left still is a subsequence of any match.
    """
    if encoding == "twig":
        return [twig_sequence(root)]
    return [[label for _, label in reversed(c) if label != "*"] for c in chains(root)]


CHAIN_STEP = "profile_id long, chain_no int, step_no int, axis string, label string"
TESTED_STEP = CHAIN_STEP + ", tests array<struct<name:string,op:string,value:string>>"
PROFILE_NODE = "profile_id long, q int, qparent int, level int, axis string, label string, tests array<struct<name:string,op:string,value:string>>, n_children int"


def chain_rows(profiles: list[tuple[int, str]]) -> list[tuple[int, int, int, str, str]]:
    """(profile_id, chain_no, step_no, axis, label)."""
    return [(pid, n, k, axis, label) for pid, text in profiles for n, c in enumerate(chains(parse(text))) for k, (axis, label) in enumerate(c)]


def tested_rows(profiles: list[tuple[int, str]]) -> list[tuple]:
    """chain_rows with the conditions of each step."""
    out = []
    for pid, text in profiles:
        todo, n = [[parse(text)]], 0
        while todo:
            c = todo.pop()
            if c[-1].children:
                todo += [[*c, x] for x in reversed(c[-1].children)]
            else:
                out += [(pid, n, k, s.axis, s.label, [{"name": a, "op": o, "value": v} for a, o, v in s.tests]) for k, s in enumerate(c)]
                n += 1
    return out


def node_rows(profiles: list[tuple[int, str]]) -> list[tuple]:
    """PROFILE_NODE of every step, numbered in preorder."""
    out = []
    for pid, text in profiles:
        todo, n = [(parse(text), None, 0)], 0
        while todo:
            s, up, level = todo.pop()
            out.append((pid, n, up, level, s.axis, s.label, [{"name": a, "op": o, "value": v} for a, o, v in s.tests], len(s.children)))
            todo += [(c, n, level + 1) for c in reversed(s.children)]
            n += 1
    return out


def parsed(profiles: DataFrame, rows=chain_rows, schema: str = CHAIN_STEP) -> DataFrame:
    """chain_rows or node_rows of a table (profile_id, xpath), parsed where it lies."""
    ship_package(profiles.sparkSession)
    names = [f.strip().split(" ")[0] for f in re.split(r",(?![^<]*>)", schema)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            got = rows(list(zip(b.column("profile_id").to_pylist(), b.column("xpath").to_pylist())))
            yield pa.RecordBatch.from_pylist([dict(zip(names, r)) for r in got], schema=kinds)

    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import StructType

    kinds = to_arrow_schema(StructType.fromDDL(schema))
    return profiles.select("profile_id", "xpath").mapInArrow(run, schema)


def workload(spark: SparkSession, docs: DataFrame, n_docs: int, n_profiles: int, doc_sel: int = 50, hit: float = 0.25) -> DataFrame:
    """profile_id, xpath, destination, active: a deterministic set over order trees; see FIXTURES.

    The paths of target orders are read by a join on the order number, for as many orders as there are profiles.
    """
    base = spark.range(n_profiles).selectExpr(
        "id AS i",
        f"id >= 4 AND id % 100 < {int(100 * hit)} AS sat",
        f"cast(((id * 7919) % {n_docs}) div 100 AS bigint) AS b",
    ).selectExpr("*", f"100 * b + pmod(cast(i % {doc_sel} AS bigint) - 7 * b, 100) AS t0").selectExpr(
        "*", "if(i >= 4 AND NOT sat AND i % 4 = 1, 20 * (t0 div 20) + 4 + t0 % 4, t0) AS t"
    )
    targets = docs.join(base.select(F.col("t").alias("doc_id")).distinct(), "doc_id", "left_semi")
    paths = leaf_paths(targets).select("doc_id", F.transform("paths", lambda p: F.slice(p, 3, F.size(p) - 2)).alias("paths"))
    x = base.join(paths, F.col("t") == F.col("doc_id"), "left")
    # the longest path (the first of equals), or a path by number
    longest = "element_at(array_sort(transform(paths, (p, k) -> named_struct('n', -size(p), 'k', k, 'p', transform(p, y -> named_struct('l', y.l, 'q', y.a['qty']))))), 1).p"
    numbered = "transform(paths[cast((i div 4) % size(paths) AS int)], y -> named_struct('l', y.l, 'q', y.a['qty']))"
    x = x.selectExpr("*", f"if((i div 2) % 2 = 0, {longest}, {numbered}) AS path", "transform(paths, p -> p[0].l) AS tops", "paths[0][1].l AS pri")
    x = x.selectExpr("*", "slice(path, greatest(1, size(path) - cast(1 + i % 8 AS int)), size(path)) AS kept0")
    kept = "CASE WHEN sat THEN kept0 WHEN i % 4 = 0 THEN concat(slice(kept0, 1, size(kept0) - 1), array(named_struct('l', concat('zz_', cast(i % 50 AS string)), 'q', cast(null AS string)))) ELSE reverse(kept0) END"
    x = x.selectExpr("*", f"{kept} AS kept")
    sep = "if(k = 0, '', if((i + k) % 3 = 0, '//', '/'))"
    value = "if(sat AND i % 5 = 3 AND y.l = 'line' AND y.q IS NOT NULL, concat('[@qty=', y.q, ']'), '')"
    body = f"array_join(transform(kept, (y, k) -> concat({sep}, y.l, {value})), '')"
    twig = "if(sat AND i % 5 = 2, concat('[head/', pri, ']'), '')"
    xpath = f"""CASE WHEN i < 4 THEN concat('/', element_at(array('order', 'invoice', 'shipment', 'ticket'), cast(i AS int) + 1), '/deal/head')
        WHEN NOT sat AND i % 4 = 2 THEN concat('//deal//head//brand_', cast(i % 25 AS string))
        WHEN NOT sat AND i % 4 = 3 THEN concat('//deal//line//pri_', cast(1 + i % 5 AS string))
        ELSE concat('//deal', {twig}, '//', {body}) END"""
    return x.selectExpr("i AS profile_id", f"{xpath} AS xpath", "concat('sub_', cast(i % 97 AS string)) AS destination", "true AS active")
