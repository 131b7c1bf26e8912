"""Messages as text: strict XML events, HTML recovery, packed trees from either, and serialisation back."""

from __future__ import annotations

import re
from collections.abc import Iterator
from html import unescape

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twigsieve.runtime import ship_package

# HTML elements without content, with raw content, and closed by a sibling of their own kind.
VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "source", "track", "wbr"}
RAW = {"script", "style"}
SELF_CLOSING = {"p", "li"}
MARK = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[(.*?)\]\]>|<![^>]*>|<\?.*?\?>|<(/?)([A-Za-z_][\w:.-]*)((?:\s+[^\s=>/]+(?:\s*=\s*(?:\"[^\"]*\"|'[^']*'|[^\s>]+))?)*)\s*(/?)>", re.S)
ATTR = re.compile(r"([^\s=>/]+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+)))?")


class NotWellFormed(ValueError):
    pass


def events(text: str, mode: str = "xml") -> Iterator[tuple]:
    """('start', label, attributes), ('text', characters) and ('end', label) in order."""
    html, at, open_ = mode == "html", 0, []
    n = len(text)
    while at < n:
        m = MARK.search(text, at)
        if m is None:
            if text[at:].strip() or html:
                yield ("text", unescape(text[at:]))
            break
        if m.start() > at:
            yield ("text", unescape(text[at : m.start()]))
        at = m.end()
        if m[1] is not None:
            yield ("text", m[1])
        if m[3] is None:
            continue
        label = m[3].lower() if html else m[3]
        if m[2]:
            if html:
                if label in open_:
                    while True:
                        x = open_.pop()
                        yield ("end", x)
                        if x == label:
                            break
            else:
                if not open_ or open_[-1] != label:
                    raise NotWellFormed(f"unexpected </{label}>")
                open_.pop()
                yield ("end", label)
            continue
        if html and label in SELF_CLOSING and open_ and open_[-1] == label:
            yield ("end", open_.pop())
        attrs = {(a[0].lower() if html else a[0]): unescape(a[1] or a[2] or a[3]) for a in ATTR.findall(m[4] or "")}
        yield ("start", label, attrs)
        if m[5] or html and label in VOID:
            yield ("end", label)
        elif html and label in RAW:
            end = re.compile(rf"</{label}\s*>", re.I).search(text, at)
            stop = end.start() if end else n
            if stop > at:
                yield ("text", text[at:stop])
            at = end.end() if end else n
            yield ("end", label)
        else:
            open_.append(label)
    if open_ and not html:
        raise NotWellFormed(f"<{open_[-1]}> is not closed")
    while open_:
        yield ("end", open_.pop())


def packed(text: str | None, mode: str) -> tuple[list[str], list[int], list[dict]]:
    """labels, depths and values (attributes; own characters under 'text') of one message."""
    labels, depths, attrs, path = [], [], [], []
    for e in events(text or "", mode):
        if e[0] == "start":
            labels.append(e[1])
            depths.append(len(path))
            attrs.append(dict(e[2]))
            path.append(len(labels) - 1)
        elif e[0] == "end":
            path.pop()
        elif path and e[1].strip():
            a = attrs[path[-1]]
            a["text"] = a.get("text", "") + e[1]
    return labels, depths, attrs


def shred(messages: DataFrame, id_col: str = "doc_id", text_col: str = "xml", mode: str = "xml") -> DataFrame:
    """Packed trees of text messages. Strict mode raises on a message that isn't well-formed; a null or empty one has no node.

    In HTML several top elements are put under one root of their first, as recovery does.
    """
    ship_package(messages.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kind = pa.list_(pa.map_(pa.string(), pa.string()))
        for b in batches:
            rows = [packed(t.as_py(), mode) for t in b.column("t")]
            yield pa.RecordBatch.from_arrays(
                [b.column("doc_id"), pa.array([0] * b.num_rows, pa.int32()), pa.array([r[0] for r in rows], pa.list_(pa.string())), pa.array([r[1] for r in rows], pa.list_(pa.int32())), pa.array([[list(a.items()) for a in r[2]] for r in rows], kind)],
                ["doc_id", "family", "labels", "depths", "attrs"],
            )

    src = messages.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("t"))
    return src.mapInArrow(run, "doc_id long, family int, labels array<string>, depths array<int>, attrs array<map<string,string>>")


def serialise(docs: DataFrame) -> DataFrame:
    """doc_id, family, xml: packed trees as text, by one fold with the stack of open labels; attributes in name order."""
    safe = lambda c: F.replace(F.replace(F.replace(F.replace(c, F.lit("&"), F.lit("&amp;")), F.lit("<"), F.lit("&lt;")), F.lit(">"), F.lit("&gt;")), F.lit('"'), F.lit("&quot;"))
    names = lambda a: F.array_sort(F.filter(F.map_keys(a), lambda k: k != "text"))
    opened = lambda x: F.concat(
        F.lit("<"), x["labels"], F.array_join(F.transform(names(x["attrs"]), lambda k: F.concat(F.lit(" "), k, F.lit('="'), safe(F.element_at(x["attrs"], k)), F.lit('"'))), ""), F.lit(">"),
        F.coalesce(safe(F.try_element_at(x["attrs"], F.lit("text"))), F.lit("")),
    )
    close = lambda labels: F.array_join(F.transform(F.reverse(labels), lambda l: F.concat(F.lit("</"), l, F.lit(">"))), "")
    zero = F.expr("named_struct('s', cast(array() AS array<string>), 'out', cast(array() AS array<string>))")

    def step(acc, x):
        gone = F.slice(acc["s"], x["depths"] + 1, F.size(acc["s"]))
        return F.struct(F.concat(F.slice(acc["s"], F.lit(1), x["depths"]), F.array(x["labels"])).alias("s"), F.concat(acc["out"], F.array(close(gone), opened(x))).alias("out"))

    xml = F.aggregate(F.arrays_zip("labels", "depths", "attrs"), zero, step, lambda a: F.concat(F.array_join(a["out"], ""), close(a["s"])))
    return docs.select("doc_id", "family", xml.alias("xml"))
