"""Removal of every byte covered by a 200-byte string that starts more than once in the corpus.

A window of WINDOW bytes belongs to its *anchor*: its smallest hashed GRAM-byte string, the leftmost of equals. Equal
windows have equal anchors at equal places, so only windows of one anchor need be compared. Neighbouring windows with
one anchor form a *run*, stored as hashes and places only (about one row per 80 bytes of text):

1. runs meet by anchor. Equal runs of one buffer are known at once, and one of them goes on, so a line that stands
   in very many texts doesn't gather them. Runs that are equal as a whole (all their windows repeat) are known by two
   independent 64-bit hashes, the anchor's and one of the whole run's bytes;
2. anchors with different runs are searched: one text of each different run is cut out and the runs of an anchor
   are suffix-sorted by what follows and by what precedes the anchor (``suffix_sort``); clusters of the two orders
   give exactly the shared windows, verified on the bytes;
3. an anchor with over GROUP runs (the edge of a passage in very many texts) is split before it is sorted, as a
   quicksort of suffixes does: every run is compared with one pivot, on the bytes. Windows inside both common
   extensions are shared with the pivot. Two runs can share any other window only if they leave the pivot at the same
   place with the same byte, on the same side: that place, side and byte name a smaller anchor, and so on until all
   groups are small. The pivot is dealt out beside its runs, which are never gathered;
4. repeated windows join their texts, and covered bytes go.

Windows are judged on the input texts, overlaps count, and matches never cross documents.

Defined cases: null text is empty; texts under WINDOW bytes keep all; repeated rows cover each other; rows with one
doc_id are told apart by their text; removed bytes may leave a text that isn't UTF-8 (``kept`` is binary); other
columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import struct
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from twigsieve.llm.suffix_sort import PrefixHashes, shared_windows
from twigsieve.runtime import kept, on_disk, ship_package, tidied

WINDOW = 200
GRAM = 40
GROUP = 4000
PARTS = 16
TOGETHER = 2000
BUFFER = 1_000_000
STRETCH = 4_000_000
BROADCAST_KEYS = 500_000  # 16 bytes each
NO_ID = -(1 << 63)
RUN = {"k": pa.int64(), "h": pa.int64(), "anchor": pa.int64(), "at": pa.int32(), "n": pa.int32(), "rel": pa.int32(), "bytes": pa.binary()}
RUN_SCHEMA = "k long, h long, anchor long, at int, n int, rel int, bytes binary"


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def sliding_min(x: np.ndarray, w: int) -> np.ndarray:
    """Minimum of each w neighbours, by block-wise running minima from both ends."""
    n = len(x) - w + 1
    pad = -len(x) % w
    y = np.concatenate([x, np.full(pad, np.iinfo(x.dtype).max, x.dtype)]).reshape(-1, w)
    fore = np.minimum.accumulate(y, axis=1).ravel()
    back = np.minimum.accumulate(y[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(back[:n], fore[w - 1 : w - 1 + n])


def runs_of(raw: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, ...]:
    """Runs in a buffer of documents that end at `ends`: (first window, windows, anchor place, anchor hash, run hash).

    The run hash is of another family than the anchor's, over all of the run's bytes and the anchor's place.
    """
    none = (np.zeros(0, np.int64),) * 3 + (np.zeros(0, np.uint64),) * 2
    if len(raw) < WINDOW:
        return none
    h = PrefixHashes(raw)
    gram = mix(h.of(np.arange(len(raw) - GRAM + 1), GRAM))
    place = np.arange(len(gram), dtype=np.uint64)  # below 2^28, as texts come in stretches
    key = (gram >> np.uint64(28) << np.uint64(28)) | place  # 36 bits of the hash, then the place: leftmost of equals
    anchor = (sliding_min(key, WINDOW - GRAM + 1) & np.uint64((1 << 28) - 1)).astype(np.int64)
    starts = np.concatenate([[0], ends[:-1]])
    whole = np.zeros(len(anchor) + 1, np.int32)  # windows inside one document
    fits = ends - starts >= WINDOW
    np.add.at(whole, starts[fits], 1)
    np.add.at(whole, ends[fits] - WINDOW + 1, -1)
    inside = np.cumsum(whole[:-1]) > 0
    new = np.ones(len(anchor), bool)
    new[1:] = (anchor[1:] != anchor[:-1]) | ~inside[:-1]
    first = np.flatnonzero(new & inside)
    if not len(first):
        return none
    stop = np.flatnonzero(np.concatenate([new[1:] | ~inside[1:], [True]]) & inside)
    count = stop - first + 1
    a = anchor[first]
    view = memoryview(raw.data)
    whole_hash = np.array([xxhash.xxh3_64_intdigest(view[i:j]) for i, j in zip(first.tolist(), (first + count + WINDOW - 1).tolist())], np.uint64)
    return first, count, a, gram[a], mix(whole_hash + (a - first).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))


def keyed(docs: DataFrame) -> DataFrame:
    """doc_id, text, and a row's key: the id (or NO_ID) and the text's hash."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    return rows.withColumns({"k": F.coalesce("doc_id", F.lit(NO_ID)), "h": F.xxhash64("text")})


def buffers(texts: pa.Array) -> Iterator[tuple[list[bytes], np.ndarray, np.ndarray]]:
    """About BUFFER bytes of texts together: (stretches, their rows, where in its text each begins).

    A long text comes in stretches that share WINDOW - 1 bytes, so each of its windows is in one of them.
    """
    part, row, offset, size = [], [], [], 0
    for i, t in enumerate(texts):
        raw = t.as_py().encode()
        for at in range(0, max(1, len(raw) - WINDOW + 1), STRETCH):
            part.append(raw[at : at + STRETCH + WINDOW - 1])
            row.append(i)
            offset.append(at)
            size += len(part[-1])
            if size >= BUFFER:
                yield part, np.array(row), np.array(offset)
                part, row, offset, size = [], [], [], 0
    if part:
        yield part, np.array(row), np.array(offset)


def find_runs(rows: DataFrame) -> DataFrame:
    """anchor, run, k, h, at, n, rel, known for every run of every text.

    known: it stands earlier in the same buffer, on the bytes; such rows have a key of their own in the anchor's place.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ks, hs = b.column("k").to_numpy(), b.column("h").to_numpy()
            for part, row, offset in buffers(b.column("text")):
                ends = np.cumsum([len(p) for p in part])
                raw = b"".join(part)
                first, count, a, ah, rh = runs_of(np.frombuffer(raw, np.uint8), ends)
                of_part = np.searchsorted(ends, first, side="right")
                doc, starts = row[of_part], np.concatenate([[0], ends[:-1]])
                k, h, at = ks[doc], hs[doc], first - starts[of_part] + offset[of_part]
                _, lead, of, times = np.unique(rh, return_index=True, return_inverse=True, return_counts=True)
                lead = lead[of]
                known = np.zeros(len(first), np.int8)  # 1: a later copy, 2: the first of copies
                for r in np.flatnonzero(times[of] > 1).tolist():
                    q, size_ = int(lead[r]), int(count[r]) + WINDOW - 1
                    if q != r and count[q] == count[r] and raw[first[q] : first[q] + size_] == raw[first[r] : first[r] + size_]:
                        known[r], known[q] = 1, 2
                spread = mix(k.view(np.uint64) + mix(h.view(np.uint64) + at.astype(np.uint64)))
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(np.where(known == 1, spread, ah).view(np.int64)), pa.array(rh.view(np.int64)), pa.array(k), pa.array(h),
                        pa.array(at, pa.int32()), pa.array(count, pa.int32()), pa.array(a - first, pa.int32()), pa.array(known > 0),
                    ],
                    ["anchor", "run", "k", "h", "at", "n", "rel", "known"],
                )

    return rows.select("text", "k", "h").mapInArrow(tidied(run), "anchor long, run long, k long, h long, at int, n int, rel int, known boolean")


def with_texts(spans: DataFrame, rows: DataFrame, how: str) -> DataFrame:
    """spans(k, h, ...) of a text gathered to one row and joined with it."""
    lists = spans.groupBy("k", "h").agg(F.collect_list(F.struct(*[c for c in spans.columns if c not in ("k", "h")])).alias("spans"))
    return rows.join(lists, ["k", "h"], how)


def cut_out(found: DataFrame, rows: DataFrame) -> DataFrame:
    """found's runs with their bytes; hot stays."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in (b.slice(at, 500) for b in batches for at in range(0, b.num_rows, 500)):
            spans = b.column("spans").flatten()
            owner = np.repeat(np.arange(b.num_rows), np.diff(b.column("spans").offsets.to_numpy()))
            raws = [t.as_py().encode() for t in b.column("text")]
            at, n = spans.field("at").to_numpy(), spans.field("n").to_numpy()
            cut = [raws[o][i:j] for o, i, j in zip(owner.tolist(), at.tolist(), (at + n + WINDOW - 1).tolist())]
            own = [pa.array(b.column(c).to_numpy()[owner]) for c in ("k", "h")]
            names = ["anchor", "at", "n", "rel", "hot"]
            yield pa.RecordBatch.from_arrays([*own, *[spans.field(c) for c in names], pa.array(cut, pa.binary())], ["k", "h", *names, "bytes"])

    spans = found.select(*[c for c in RUN if c != "bytes"], "hot")
    return with_texts(spans, rows.select("k", "h", "text"), "inner").select("k", "h", "text", "spans").mapInArrow(tidied(run), RUN_SCHEMA.replace("bytes", "hot boolean, bytes"))


def common(a: bytes, b: bytes) -> int:
    """Length of the common beginning, by binary search over the bytes."""
    lo, hi = 0, min(len(a), len(b))
    while lo < hi:
        mid = (lo + hi + 1) >> 1
        lo, hi = (mid, hi) if a[:mid] == b[:mid] else (lo, mid - 1)
    return lo


def against_pivot(own: bytes, rel: int, n: int, pivot: bytes, p_rel: int) -> tuple[tuple[int, int], list[tuple[int, int, tuple]]]:
    """(least, most) bytes before the anchor of the windows shared with the pivot; and what is left: (least, most, its name)."""
    left, right = common(own[:rel][::-1], pivot[:p_rel][::-1]), common(own[rel:], pivot[p_rel:])
    lo, hi = rel - n + 1, rel
    rest = []
    if hi > left:  # windows that begin before the place where the two part
        rest.append((max(lo, left + 1), hi, (0, left, own[rel - left - 1])))
    if lo <= min(hi, left, WINDOW - right - 1):
        rest.append((lo, min(hi, left, WINDOW - right - 1), (1, right, own[rel + right])))
    return (max(lo, WINDOW - right), min(hi, left)), rest


def split_by_pivot(hot: DataFrame) -> DataFrame:
    """shared (k, h, at, n) windows of each run and its anchor's pivot, and what is left of each run under a smaller anchor."""
    pivots = hot.groupBy("anchor").agg(F.min(F.struct("bytes", "rel", "k", "h", "at")).alias("p"))
    pivots = pivots.select("anchor", "p", F.explode(F.sequence(F.lit(0), F.lit(PARTS - 1))).alias("part"))
    dealt = hot.withColumn("part", F.pmod(F.xxhash64("k", "h", "at"), F.lit(PARTS)).cast("int")).join(pivots, ["anchor", "part"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in (b.slice(at, 1000) for b in batches for at in range(0, b.num_rows, 1000)):
            shared, left = set(), []
            for x in b.to_pylist():
                p = x["p"]
                if (x["k"], x["h"], x["at"]) == (p["k"], p["h"], p["at"]):
                    continue
                (lo, hi), rest = against_pivot(x["bytes"], x["rel"], x["n"], p["bytes"], p["rel"])
                if lo <= hi:
                    shared.add((x["k"], x["h"], x["at"] + x["rel"] - hi, hi - lo + 1))
                    shared.add((p["k"], p["h"], p["at"] + p["rel"] - hi, hi - lo + 1))
                for lo, hi, name in rest:
                    skip = x["rel"] - hi
                    anchor = xxhash.xxh3_64_intdigest(struct.pack("<qiiB", x["anchor"], *name)) - (1 << 63)
                    left.append((x["k"], x["h"], anchor, x["at"] + skip, hi - lo + 1, hi, x["bytes"][skip : skip + hi - lo + WINDOW]))
            out = [(k, h, None, at, n, None, None) for k, h, at, n in shared] + left
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), RUN.values())] if out else [pa.array([], t) for t in RUN.values()], list(RUN))

    return dealt.select(*RUN, "p").mapInArrow(tidied(run), RUN_SCHEMA)


def compare_runs(cut: DataFrame) -> DataFrame:
    """k, h, at, n: stretches of windows shared with another run of the same anchor."""

    def stretches(pdf) -> pa.RecordBatch:
        anchor = pdf["anchor"].to_numpy()
        edges = np.concatenate([[0], np.flatnonzero(np.diff(anchor)) + 1, [len(anchor)]])
        groups = [np.arange(a, b) for a, b in zip(edges[:-1], edges[1:]) if b - a > 1]
        rel, n = pdf["rel"].to_numpy().astype(np.int64), pdf["n"].to_numpy().astype(np.int64)
        hit = shared_windows([bytes(x) for x in pdf["bytes"]], rel, groups, WINDOW, rel - n + 1, rel)
        # windows in order of place: l falls as the place grows
        edge = np.diff(np.concatenate([np.zeros((len(hit), 1), np.int8), hit.astype(np.int8), np.zeros((len(hit), 1), np.int8)], axis=1), axis=1)
        r1, lo = np.nonzero(edge == 1)
        _, hi = np.nonzero(edge == -1)
        at = pdf["at"].to_numpy()[r1] + rel[r1] - (hi - 1)
        return pa.RecordBatch.from_pydict({"k": pa.array(pdf["k"].to_numpy()[r1]), "h": pa.array(pdf["h"].to_numpy()[r1]), "at": pa.array(at, pa.int32()), "n": pa.array(hi - lo, pa.int32())})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import pandas as pd

        held = None
        for b in (b.slice(at, 2000) for b in batches for at in range(0, b.num_rows, 2000)):
            pdf = b.to_pandas()
            pdf = pdf if held is None else pd.concat([held, pdf], ignore_index=True)
            begin = 0
            for end in (np.flatnonzero(np.diff(pdf["anchor"].to_numpy())) + 1).tolist():
                if end - begin >= TOGETHER:
                    yield stretches(pdf.iloc[begin:end].reset_index(drop=True))
                    begin = end
            held = pdf.iloc[begin:].reset_index(drop=True)
        if held is not None and len(held):
            yield stretches(held)

    return cut.select(*RUN).repartition("anchor").sortWithinPartitions("anchor").mapInArrow(tidied(run), "k long, h long, at int, n int")


def covered(rows: DataFrame) -> DataFrame:
    """k, h, at, n: stretches of window starts whose windows occur more than once."""
    runs = find_runs(rows)
    w = W.partitionBy("anchor")
    ordered = w.orderBy("run", "k", "h", "at")
    same = lambda c: F.coalesce(c == F.col("run"), F.lit(False))
    runs = runs.withColumns(
        {
            "before": same(F.lag("run").over(ordered)), "after": same(F.lead("run").over(ordered)),
            "many": F.min("run").over(w) != F.max("run").over(w), "hot": F.count("*").over(w) > GROUP,
        }
    ).where("before or after or many or known")
    found = kept(runs)
    spans = found.where("before or after or known").select("k", "h", "at", "n")
    differing = found.where("many and not before")
    cut = kept(cut_out(differing, rows))
    groups, hot = cut.where("not hot").select(*RUN), cut.where("hot").select(*RUN)
    while hot.limit(1).count():  # at most as often as an anchor has windows; written, as plans would nest
        split = on_disk(split_by_pivot(hot), "pivot-split", small=True)
        spans = spans.unionByName(split.where("anchor is null").select("k", "h", "at", "n"))
        left = split.where("anchor is not null")
        left = left.join(left.groupBy("anchor").agg(F.count("*").alias("c")).where("c > 1"), "anchor")
        groups = groups.unionByName(left.where(F.col("c") <= GROUP).select(*RUN))
        hot = on_disk(left.where(F.col("c") > GROUP).select(*RUN), "hot-runs", small=True)
    return spans.unionByName(compare_runs(groups))


def covered_bytes(size: int, at: np.ndarray, n: np.ndarray) -> np.ndarray:
    """Mask of the bytes under windows that start at at..at+n-1."""
    edge = np.zeros(size + 1, np.int32)
    np.add.at(edge, at, 1)
    np.add.at(edge, at + n - 1 + WINDOW, -1)
    return np.cumsum(edge[:-1]) > 0


def remove_repeats(docs: DataFrame, with_kept: bool = False) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256; with_kept adds kept binary."""
    spark = docs.sparkSession
    ship_package(spark)
    rows = keyed(docs)
    spans = kept(covered(rows))
    names = spans.select("k", "h").distinct()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = {c: [] for c in ("n_bytes", "n_removed", "n_spans", "kept_sha256", "kept")}
            for text, spans in zip(b.column("text"), b.column("spans")):
                raw = np.frombuffer(text.as_py().encode(), np.uint8)
                s = spans.values
                gone = covered_bytes(len(raw), s.field("at").to_numpy().astype(np.int64), s.field("n").to_numpy().astype(np.int64))
                kept = raw[~gone].tobytes()
                out["n_bytes"].append(len(raw))
                out["n_removed"].append(int(gone.sum()))
                out["n_spans"].append(int(np.count_nonzero(np.diff(np.concatenate([[False], gone]).astype(np.int8)) == 1)))
                out["kept_sha256"].append(hashlib.sha256(kept).hexdigest())
                out["kept"].append(kept if with_kept else None)
            yield pa.RecordBatch.from_pydict({"doc_id": b.column("doc_id"), **{c: pa.array(v, {"kept": pa.binary(), "kept_sha256": pa.string()}.get(c, pa.int64())) for c, v in out.items()}})

    # texts without a repeated window don't move
    small = names.count() <= BROADCAST_KEYS
    touched = names.withColumn("touched", F.lit(True))
    marked = rows.join(F.broadcast(touched) if small else touched, ["k", "h"], "left")
    raw: Column = F.col("text").cast("binary")
    plain = marked.where("touched is null").select(
        "doc_id", F.octet_length("text").cast("long").alias("n_bytes"), F.lit(0).cast("long").alias("n_removed"), F.lit(0).cast("long").alias("n_spans"), F.sha2(raw, 256).alias("kept_sha256"),
        (raw if with_kept else F.lit(None).cast("binary")).alias("kept"),
    )
    cut = with_texts(spans, marked.where("touched").select("doc_id", "text", "k", "h"), "inner").select("doc_id", "text", "spans")
    out = plain.unionByName(cut.mapInArrow(tidied(run), "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary"))
    return out if with_kept else out.drop("kept")
