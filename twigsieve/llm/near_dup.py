"""Near-duplicate documents: banded MinHash candidates, odd-sketch verification, exact links on full shingle sets.

A document's set is its distinct 5-word shingles (A-Z lower-cased; fewer words: the whole sequence as one). Equal
sets are one *node*. SAMPLES MinHash samples per node are cut into BANDS bands; the samples are also folded into an
*odd sketch*, a bitmap in which each sample flips one bit: the population count of two sketches' XOR estimates the
similarity, most precisely where it is high. Nodes that share a band are candidates:

1. every node of a band's bucket is held against the bucket's hub (its smallest node by hash, so that a group of
   copies has one hub in most of its buckets): pairs are linear in the bucket's size;
2. pairs whose sketches estimate at least LOW are confirmed on the full sets: 100 * |A n B| >= 75 * |A u B|; the
   links give components;
3. *families* are components of the sketches' pairs of at least LOW. Buckets whose nodes aren't all of one family are
   searched in blocks for sketch pairs that join two families; a block gives a spanning forest, not its pairs;
4. a family that holds several components is searched for the links between them: nodes outside its largest
   component, in blocks of BLOCK, meet all others by their sketches alone. Only nodes with a near sketch of another
   component go on; they get their texts, and a task confirms pairs of different components on full sets, the closest
   first, skips what is joined meanwhile, and gives the components that it joins, never its pairs.

A node is named by its smallest row, a *key* that sorts by doc_id (nulls last), then by the text's digest. So the least
key of a component names its smallest doc_id, and nothing is grouped or joined by component. No bucket or family is
gathered in one task, and no pair inside a component is looked at again.

A pair of similarity 0.75 shares no band with probability (1 - 0.75^4)^32 = 5e-6, and its sketches estimate less than
LOW with probability 2e-6 (exact for independent samples and places); both are less for closer pairs.

Defined cases: null or empty text, or no word, has an empty set and is linked with nothing; rows with one doc_id are
nodes by their own texts; a null doc_id never is a component_id unless no other id is there; columns other than
doc_id and text are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import math
import struct
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from twigsieve.llm.components import components
from twigsieve.runtime import on_disk, ship_package, tidied

SHINGLE = 5
BANDS, ROWS = 32, 4
SAMPLES = BANDS * ROWS
SKETCH_BITS = 512
PERCENT = 75
LOW = 0.52
BLOCK = 128
BUCKET_BLOCK = 512
SIDE_ROWS = 100
BROADCAST_IDS = 500_000  # 8 bytes each, 16 to 32 in a hash table
MEMO_WORDS = 100_000
_rng = np.random.default_rng(20_11)
MUL = _rng.integers(1, 1 << 32, SAMPLES, dtype=np.uint32) | np.uint32(1)
ADD = _rng.integers(0, 1 << 32, SAMPLES, dtype=np.uint32)
POWERS = np.array([pow(0x9E3779B97F4A7C15, e, 1 << 64) for e in range(SHINGLE)], np.uint64)


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class WordHashes(dict):
    def __missing__(self, w: bytes) -> int:
        if len(self) > MEMO_WORDS:
            self.clear()
        got = self[w] = xxhash.xxh3_64_intdigest(w)
        return got


def shingles(text: str, memo: WordHashes) -> np.ndarray:
    """Sorted distinct 64-bit shingle hashes; bytes.lower and bytes.split touch exactly A-Z and the six ASCII blanks."""
    words = text.encode("utf-8", "surrogatepass").lower().split()
    n = len(words)
    if not n:
        return np.zeros(0, np.uint64)
    h = np.fromiter(map(memo.__getitem__, words), np.uint64, n)
    if n < SHINGLE:
        return mix(np.array([int((h * POWERS[:n]).sum(dtype=np.uint64)) ^ n], np.uint64))
    m = n - SHINGLE + 1
    s = h[:m] * POWERS[0]
    for j in range(1, SHINGLE):
        s = s + h[j : m + j] * POWERS[j]
    return np.unique(mix(s))


def fingerprint(s: np.ndarray) -> bytes:
    """16 bytes that name a set."""
    return xxhash.xxh3_128_digest(s.tobytes())


def min_samples(s: np.ndarray) -> np.ndarray:
    x = (s >> np.uint64(32)).astype(np.uint32)
    low = np.full(SAMPLES, 0xFFFFFFFF, np.uint32)
    for at in range(0, len(x), 2048):
        np.minimum(low, (x[at : at + 2048, None] * MUL + ADD).min(axis=0), out=low)
    return low


def band_keys(samples: np.ndarray) -> np.ndarray:
    """nodes x SAMPLES -> nodes x BANDS keys; the band's number is part of the key."""
    v = samples.reshape(-1, BANDS, ROWS).astype(np.uint64)
    k = np.broadcast_to(np.arange(1, BANDS + 1, dtype=np.uint64), v.shape[:2]).copy()
    for j in range(ROWS):
        k = mix(k * np.uint64(0x9E3779B97F4A7C15) + v[:, :, j])
    return k.view(np.int64)


def odd_sketches(samples: np.ndarray) -> np.ndarray:
    """nodes x SAMPLES -> nodes x SKETCH_BITS/64 words of parities."""
    place = mix(samples.astype(np.uint64) | (np.arange(SAMPLES, dtype=np.uint64) << np.uint64(32))) % np.uint64(SKETCH_BITS)
    flat = np.arange(len(samples))[:, None] * SKETCH_BITS + place.astype(np.int64)
    bits = (np.bincount(flat.ravel(), minlength=len(samples) * SKETCH_BITS) & 1).astype(np.uint8)
    return np.packbits(bits.reshape(len(samples), SKETCH_BITS), axis=1, bitorder="little").view("<i8")


def most_differing(similarity: float) -> int:
    """The largest XOR population count that still estimates at least this similarity."""
    return int(SKETCH_BITS / 2 * (1 - math.exp(-4 * SAMPLES * (1 - similarity) / SKETCH_BITS)))


def differing(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: F.bit_count(x.bitwiseXOR(y))), F.lit(0), lambda s, x: s + x)


def text_key(text: Column) -> Column:
    """16 bytes that name a text; null is as empty."""
    return F.unhex(F.md5(F.coalesce(text, F.lit("")).cast("binary")))


def row_key(doc_id: int | None, text: str) -> bytes:
    """25 bytes that sort by doc_id, nulls last, then by the text's digest."""
    return struct.pack(">BQ", doc_id is None, (doc_id or 0) + (1 << 63)) + hashlib.md5(text.encode("utf-8", "surrogatepass")).digest()


def id_of(key: Column) -> Column:
    """The doc_id of a key."""
    number = F.conv(F.hex(F.substring(key, 2, 8)), 16, -10).cast("long").bitwiseXOR(F.lit(-(1 << 63)))
    return F.when(F.hex(F.substring(key, 1, 1)) == "00", number)


def signatures(docs: DataFrame) -> DataFrame:
    """doc_id, key, n_shingles, fp (null without words), nid (64 bits of fp), sketch array<long>, bands array<long>."""
    ship_package(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memo = WordHashes()
        for b in batches:
            for at in range(0, b.num_rows, 256):
                part = b.slice(at, 256)
                ids = part.column("doc_id").to_pylist()
                n, keys, fps, low = [], [], [], np.zeros((part.num_rows, SAMPLES), np.uint32)
                for i, t in enumerate(part.column("text")):
                    text = t.as_py()
                    s = shingles(text, memo)
                    keys.append(row_key(ids[i], text))
                    n.append(len(s))
                    fps.append(fingerprint(s) if len(s) else None)
                    if len(s):
                        low[i] = min_samples(s)
                sketch, bands = odd_sketches(low), band_keys(low)
                lists = lambda x: pa.ListArray.from_arrays(pa.array(np.arange(0, x.size + 1, x.shape[1]), pa.int32()), pa.array(x.ravel(), pa.int64()))
                yield pa.RecordBatch.from_arrays(
                    [part.column("doc_id"), pa.array(keys, pa.binary()), pa.array(n, pa.int64()), pa.array(fps, pa.binary()), pa.array([None if f is None else int.from_bytes(f[:8], "little", signed=True) for f in fps], pa.int64()), lists(sketch), lists(bands)],
                    ["doc_id", "key", "n_shingles", "fp", "nid", "sketch", "bands"],
                )

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    return rows.mapInArrow(tidied(run), "doc_id long, key binary, n_shingles long, fp binary, nid long, sketch array<long>, bands array<long>")


def hub_pairs(nodes: DataFrame) -> DataFrame:
    """(x, y, a, b): nids and keys of every node and the hub of each of its buckets, once, if their sketches are near enough.

    Two nodes with one nid only make more candidates: pairs are confirmed by their keys.
    """
    rows = nodes.select("nid", F.explode("bands").alias("key"))
    hubs = rows.groupBy("key").agg(F.min("nid").alias("hub"), F.max("nid").alias("last")).where("hub != last").select("key", "hub")
    pairs = rows.join(hubs, "key").where("nid != hub").select(F.col("nid").alias("x"), F.col("hub").alias("y")).distinct()
    side = lambda n, k, s: nodes.select(F.col("nid").alias(n), F.col("key").alias(k), F.col("sketch").alias(s))
    near = pairs.join(side("x", "a", "sx"), "x").join(side("y", "b", "sy"), "y")
    return near.where(differing(F.col("sx"), F.col("sy")) <= most_differing(LOW)).select("x", "y", "a", "b")


def linked(x: np.ndarray, y: np.ndarray) -> bool:
    if PERCENT * max(len(x), len(y)) > 100 * min(len(x), len(y)):
        return False
    both = len(np.intersect1d(x, y, assume_unique=True))
    return 100 * both >= PERCENT * (len(x) + len(y) - both)


def fetch_texts(need: DataFrame, docs: DataFrame) -> DataFrame:
    """need(key, ...) with a text for each row of its doc_id; few ids go to the texts, many meet them by a shuffle."""
    need = need.withColumn("rep", id_of(F.col("key")))
    text = docs.select(F.col("doc_id").cast("long").alias("of"), "text")
    ids = need.select(F.col("rep").alias("wanted")).distinct()
    if need.count() <= BROADCAST_IDS:
        text = text.join(F.broadcast(ids), F.col("of").eqNullSafe(F.col("wanted")), "left_semi")
    return need.join(text, F.col("rep").eqNullSafe(F.col("of"))).drop("of", "rep")


def set_of(key: bytes, text: str | None, memo: WordHashes) -> np.ndarray | None:
    """The shingles of a text, if it is the one that the key names: another row may have the same doc_id."""
    return shingles(text or "", memo) if hashlib.md5((text or "").encode("utf-8", "surrogatepass")).digest() == key[9:] else None


def confirm(pairs: DataFrame, docs: DataFrame) -> DataFrame:
    """pairs(a, b), a written table, with the exact answer `linked`, from the full sets of both texts.

    Pairs are dealt by (b, a part of a), SIDE_ROWS to a group, so a hub's pairs spread; a group gets each text it needs once.
    """
    groups = max(1, -(-pairs.count() // SIDE_ROWS))
    load = pairs.groupBy("b").agg(F.ceil(F.count("*") / SIDE_ROWS).alias("parts"))
    dealt = pairs.join(load, "b").select("a", "b", F.pmod(F.xxhash64("b", F.pmod(F.xxhash64("a"), F.col("parts"))), F.lit(groups)).alias("g"))
    dealt = on_disk(dealt, "pairs", small=True)
    need = dealt.select("g", F.col("a").alias("key")).unionByName(dealt.select("g", F.col("b").alias("key"))).distinct()
    texts = fetch_texts(need, docs).select(F.col("g").alias("tg"), "key", "text")

    def check(ps: pd.DataFrame, ts: pd.DataFrame) -> pd.DataFrame:
        memo, sets = WordHashes(), {}
        for key, t in zip(ts["key"], ts["text"]):
            if bytes(key) not in sets and (s := set_of(bytes(key), t, memo)) is not None:
                sets[bytes(key)] = s
        return pd.DataFrame({"a": ps["a"], "b": ps["b"], "linked": [linked(sets[bytes(a)], sets[bytes(b)]) for a, b in zip(ps["a"], ps["b"])]})

    return on_disk(dealt.groupBy("g").cogroup(texts.groupBy("tg")).applyInPandas(check, "a binary, b binary, linked boolean"), "confirmed", small=True)


class Union(dict):
    def root(self, x):
        while (up := self.get(x, x)) != x:
            self[x] = x = self.get(up, up)
        return x

    def join(self, x, y) -> None:
        self[self.root(x)] = self.root(y)


def sorted_groups(batches: Iterator[pa.RecordBatch], key: str) -> Iterator[pd.DataFrame]:
    """Whole groups of rows that come sorted by key."""
    held = None
    for b in (b.slice(at, 2000) for b in batches for at in range(0, b.num_rows, 2000)):
        pdf = b.to_pandas()
        pdf = pdf if held is None else pd.concat([held, pdf], ignore_index=True)
        edges = np.flatnonzero(np.diff(pdf[key].to_numpy())) + 1
        for lo, hi in zip([0, *edges[:-1]], edges):
            yield pdf.iloc[lo:hi]
        held = pdf.iloc[edges[-1] :] if len(edges) else pdf
    if held is not None and len(held):
        yield held


def near_rows(sk: np.ndarray, i: int, limit: int) -> tuple[np.ndarray, np.ndarray]:
    """XOR population counts of sketch i with the sketches after it, where near enough."""
    z = np.bitwise_count(sk[i + 1 :] ^ sk[i]).sum(axis=1, dtype=np.int32)
    j = np.flatnonzero(z <= limit)
    return j + i + 1, z[j]


def forest(sk: np.ndarray, label: np.ndarray) -> list[tuple[int, int]]:
    """Pairs that join labels through near sketches: a spanning forest, found row by row in linear memory."""
    sk, label, limit, out = sk.view(np.uint64), label.copy(), most_differing(LOW), []  # bitwise_count takes the absolute value of signed numbers
    for i in range(len(sk) - 1):
        j, _ = near_rows(sk, i, limit)
        names, first = np.unique(label[j], return_index=True)
        other = names != label[i]
        if other.any():
            out += [(i, int(k)) for k in j[first[other]]]
            label[np.isin(label, names[other])] = label[i]
            if (label == label[0]).all():
                break
    return out


def near_pairs(sk: np.ndarray, label: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pairs of different labels whose sketches are near enough, the nearest first; for the few nodes of one task's group."""
    sk, limit, a, b, z = sk.view(np.uint64), most_differing(LOW), [], [], []
    for i in range(len(sk) - 1):
        j, zj = near_rows(sk, i, limit)
        keep = label[j] != label[i]
        a.append(np.full(int(keep.sum()), i))
        b.append(j[keep])
        z.append(zj[keep])
    order = np.argsort(np.concatenate(z), kind="stable")
    return np.concatenate(a)[order], np.concatenate(b)[order]


def family_edges(nodes: DataFrame, families: DataFrame) -> DataFrame:
    """(a, b): families that meet inside a bucket; a spanning forest for each pair of the bucket's blocks."""
    of = nodes.join(families.withColumnRenamed("node", "nid"), "nid", "left").select("nid", "bands", F.coalesce("comp", "nid").alias("family"))
    rows = of.select("nid", "family", F.explode("bands").alias("key"))
    open_ = rows.groupBy("key").agg(F.min("family").alias("lo"), F.max("family").alias("hi"), F.count("*").alias("n")).where("lo != hi").select("key", F.ceil(F.col("n") / BUCKET_BLOCK).cast("int").alias("blocks"))
    mine = F.pmod(F.xxhash64("nid"), F.col("blocks")).cast("int")
    meet = rows.join(open_, "key").withColumn("i", mine).select("nid", "family", "key", "i", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("j"))
    meet = meet.select("nid", "family", F.xxhash64("key", F.least("i", "j"), F.greatest("i", "j")).alias("g")).join(nodes.select("nid", "sketch"), "nid")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for pdf in sorted_groups(batches, "g"):
            family = pdf["family"].to_numpy()
            if len(pdf) > 1 and (family != family[0]).any():
                pairs = forest(np.array(pdf["sketch"].tolist(), np.int64), family)
                if pairs:
                    a, b = np.array(pairs).T
                    yield pa.RecordBatch.from_arrays([pa.array(family[a]), pa.array(family[b])], ["a", "b"])

    return meet.repartition("g").sortWithinPartitions("g").mapInArrow(tidied(run), "a long, b long")


def links_between(of: DataFrame, docs: DataFrame) -> DataFrame:
    """(a, b): components of one family that a confirmed link joins. of(key, comp, family, sketch) are the nodes."""
    sizes = of.groupBy("family", "comp").agg(F.count("*").alias("n"))
    # most: nodes of the largest component; rest: all others
    plan = sizes.groupBy("family").agg(F.max_by("comp", F.struct("n", "comp")).alias("largest"), F.max("n").alias("most"), F.sum("n").alias("all")).where("all > most")
    plan = plan.select("family", "largest", F.ceil((F.col("all") - F.col("most")) / BLOCK).cast("int").alias("us"), F.ceil(F.col("most") / BLOCK).cast("int").alias("ms"))
    placed = of.join(plan, "family").withColumn("inside", F.col("comp") == F.col("largest"))
    placed = placed.withColumn("i", F.pmod(F.xxhash64("key"), F.when(F.col("inside"), F.col("ms")).otherwise(F.col("us"))).cast("int"))
    # a node outside meets each block outside and each block inside; one inside meets each block outside
    other = F.when(F.col("inside"), F.sequence(F.lit(0), F.col("us") - 1)).otherwise(F.sequence(F.lit(0), F.col("us") + F.col("ms") - 1))
    meet = placed.withColumn("j", F.explode(other))
    place = F.when(F.col("inside"), F.col("us") + F.col("i")).otherwise(F.col("i"))
    meet = meet.select("key", "comp", "sketch", F.xxhash64("family", F.least(place, F.col("j")), F.greatest(place, F.col("j"))).alias("g"))

    def near(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """The nodes that have a near sketch of another component in their group."""
        for pdf in sorted_groups(batches, "g"):
            comp = pd.factorize(pdf["comp"].map(bytes))[0]
            if comp.max() > 0:
                a, b = near_pairs(np.array(pdf["sketch"].tolist(), np.int64), comp)
                some = np.union1d(a, b)
                if len(some):
                    yield pa.RecordBatch.from_pandas(pdf.iloc[some], schema=pa.schema([("key", pa.binary()), ("comp", pa.binary()), ("sketch", pa.list_(pa.int64())), ("g", pa.int64())]), preserve_index=False)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memo = WordHashes()
        for pdf in sorted_groups(batches, "g"):
            comp, names = pd.factorize(pdf["comp"].map(bytes))
            keys, texts = [bytes(x) for x in pdf["key"]], pdf["text"].tolist()
            a, b = near_pairs(np.array(pdf["sketch"].tolist(), np.int64), comp)
            sets = {i: set_of(keys[i], texts[i], memo) for i in set(a.tolist()) | set(b.tolist())}
            up, out = Union(), []
            for x, y in zip(a.tolist(), b.tolist()):
                if sets[x] is not None and sets[y] is not None and up.root(comp[x]) != up.root(comp[y]) and linked(sets[x], sets[y]):
                    up.join(comp[x], comp[y])
                    out.append((names[comp[x]], names[comp[y]]))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(v, pa.binary()) for v in zip(*out)], ["a", "b"])

    open_ = on_disk(meet.repartition("g").sortWithinPartitions("g").mapInArrow(tidied(near), "key binary, comp binary, sketch array<long>, g long"), "families-meet", small=True)
    return fetch_texts(open_, docs).repartition("g").sortWithinPartitions("g").mapInArrow(tidied(run), "a binary, b binary")


def marked(docs: DataFrame) -> DataFrame:
    """doc_id, key, n_shingles, component_id, kept, first for every row of docs.

    kept goes by doc_id; first is true for the rows of one id and one text of each group, and for texts without words.
    """
    sig = on_disk(signatures(docs), "signatures")
    nodes = on_disk(sig.where("fp is not null").groupBy("fp").agg(F.min("key").alias("key"), F.first("nid").alias("nid"), F.first("sketch").alias("sketch"), F.first("bands").alias("bands")), "nodes", small=True)
    pairs = on_disk(hub_pairs(nodes), "hub-pairs", small=True)
    comps = components(confirm(pairs.select("a", "b"), docs).where("linked").select("a", "b"))
    families = components(pairs.select(F.col("x").alias("a"), F.col("y").alias("b")))
    joined = components(on_disk(family_edges(nodes, families), "family-edges", small=True)).select(F.col("node").alias("family"), F.col("comp").alias("up"))
    # only nodes with a near sketch in some bucket can have a link
    of = nodes.select("key", "nid", "sketch").join(families.select(F.col("node").alias("nid"), F.col("comp").alias("near")), "nid", "left")
    of = of.withColumn("family", F.coalesce("near", "nid")).join(joined, "family", "left").withColumn("family", F.coalesce("up", "family")).where("near is not null or up is not null")
    of = of.join(comps.withColumnRenamed("node", "key"), "key", "left").select("key", "family", "sketch", F.coalesce("comp", "key").alias("comp"))
    more = components(on_disk(links_between(of, docs), "links-between", small=True)).select(F.col("node").alias("comp"), F.col("comp").alias("up"))
    comps = comps.join(more, "comp", "left").select("node", F.coalesce("up", "comp").alias("comp")).unionByName(more.join(comps.select(F.col("node").alias("comp")), "comp", "left_anti").select(F.col("comp").alias("node"), F.col("up").alias("comp")))
    least = nodes.select("fp", F.col("key").alias("node")).join(comps, "node", "left").select("fp", F.coalesce("comp", "node").alias("least"))
    out = sig.select("doc_id", "key", "n_shingles", "fp").join(least, "fp", "left")
    out = out.withColumn("component_id", F.when(F.col("fp").isNull(), F.col("doc_id")).otherwise(id_of(F.col("least"))))
    return out.select("doc_id", "key", "n_shingles", "component_id", F.col("doc_id").eqNullSafe(F.col("component_id")).alias("kept"), (F.col("fp").isNull() | (F.col("key") == F.col("least"))).alias("first"))


def near_duplicates(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, component_id, kept for every row of docs."""
    return marked(docs).select("doc_id", "n_shingles", "component_id", "kept")


def firsts(docs: DataFrame) -> DataFrame:
    """docs without the rows that are near copies of others: the rows of one id and one text of each group stay."""
    gone = marked(docs.select("doc_id", "text")).where(~F.col("first")).select(id_of(F.col("key")).alias("gone_id"), F.substring("key", 10, 16).alias("gone_text")).distinct()
    same = F.col("doc_id").cast("long").eqNullSafe(F.col("gone_id")) & (text_key(F.col("text")) == F.col("gone_text"))
    return docs.join(gone, same, "left_anti").select(*docs.columns)
