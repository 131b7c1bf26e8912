"""Which documents satisfy which profiles: the envelope methods, the automata, and what they are compared with.

``match`` is the one entrance. Profiles are control data: they come to the driver in blocks of PROFILE_BLOCK (each a
bounded broadcast), and every block passes once over the documents, which never shuffle. A worker compiles a block
once and takes documents in Arrow batches. Methods give candidates (document, profile); ``verify`` keeps the exact
ones. ``envelope_native`` is the sequential method as joins of index tables, for reading plans and for indexes too
large for a block.
"""

from __future__ import annotations

import time
import uuid
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twigsieve.functions.match import envelope_hits, has_ends, held, is_subsequence
from twigsieve.operators import automaton, index, profiles as pf, verify
from twigsieve.operators.columns import DocBatch
from twigsieve.operators.encode import as_symbols, label_counts, lps, sequence_of, symbols
from twigsieve.operators.settle import Settler, ranges
from twigsieve.runtime import on_disk, ship_package, worker_state

PROFILE_BLOCK = 20_000
PATTERNS = 2_000  # string patterns in a scan
PAIRS = 4_000_000  # candidates held at a time
METHODS = ("envelope_sequential", "envelope_batch", "bottom_up", "top_down", "unshared", "sequence_scan", "label_index", "brute_force")
STAGES = ("reading", "document_encoding", "document_index", "profile_encoding", "profile_index", "matching", "verification")
DOC_FILL = 8
AGREEMENT = "method string, n long, differing long"
COUNTERS = ("visits", "leaf_tests", "candidates", "matches", "transitions")


@dataclass(frozen=True)
class Options:
    method: str = "envelope_sequential"
    encoding: str = "chains"  # or twig (exact under ordered semantics without '//' below a branch), auto
    semantics: str = "xpath"  # or ordered
    build: str = "bulk"  # or z (bulk along a z-order curve), insert
    split: str = "overlap"  # or linear, random
    enlarge: str = "margin"  # or area: what an insertion lets grow least
    per_length: bool = False
    order: str = "alpha"  # or frequency, first_seen
    values: str = "verify"  # or state (bottom-up: conditions on states), bloom, leaf (values as leaf symbols)
    key: str = "rarest"  # or leaf, for the label index
    axes: str = "exact"  # or descendant_only
    fill: int = index.MAX_FILL
    batch: int = 1000
    exact: bool = True  # False: candidates only
    dedup: bool = False


class Compiled:
    """A block of profiles behind one method."""

    def __init__(self, rows: list[tuple[int, str]], o: Options, rank: dict[str, int] | None = None, like: Compiled | None = None):
        """like: another method's of the same rows, with which trees, symbols and what is made of a batch are shared."""
        self.o, self.clock, self._now = o, dict.fromkeys(STAGES, 0.0), time.perf_counter()
        self.ids = [p for p, _ in rows]
        self.trees = like.trees if like else [pf.parse(x) for _, x in rows]
        chains = [pf.chains(t) for t in self.trees]
        self.settler = like.settler if like else Settler(self.trees)
        self.plain = np.array([len(c) == 1 and not tested(t) for c, t in zip(chains, self.trees)], bool)
        self.descends = np.array([any(a == "//" for a, _ in (c[0][1:] if c else [])) for c in chains], bool)
        self.n_seq: list[int] = []
        labels: set[str] = set()
        shared: dict[tuple[str, ...], int] = {}  # profiles of one sequence share an entry
        refs: list[tuple[int, int]] = []  # (entry, profile)
        for k, t in enumerate(self.trees):
            kind = o.encoding if o.encoding != "auto" else ("twig" if o.semantics == "ordered" and pf.plain(t) else "chains")
            own = pf.sequences(t, kind)
            if o.values == "leaf" and kind == "chains":
                own = own + value_sequences(t)
            distinct = {tuple(s) for s in own}
            self.n_seq.append(len(distinct))
            for s in distinct:
                refs.append((shared.setdefault(s, len(shared)), k))
                labels.update(s)
        ordered = sorted(labels) if rank is None else sorted(labels, key=lambda x: (rank.get(x, len(rank)), x))
        self.sym = {x: i + 1 for i, x in enumerate(ordered)}
        alike = like and like.sym == self.sym and (like.o.values == "leaf") == (o.values == "leaf")  # on documents
        self.made = like.made if alike else {}  # of the batch at hand
        self.seqs = [[self.sym[x] for x in s] for s in shared]
        refs.sort()
        self.ref_profile = np.array([k for _, k in refs], np.int64)
        self.ref_count = np.bincount(np.array([e for e, _ in refs], np.int64), minlength=len(shared))
        self.ref_first = np.cumsum(self.ref_count) - self.ref_count
        self.lap("profile_encoding")
        if o.method in ("envelope_sequential", "envelope_batch"):
            if o.build != "insert":
                tree = index.packed_tree(self.seqs, list(range(len(self.seqs))), o.fill, o.per_length, "z" if o.build == "z" else "sequence") if self.seqs else index.EnvelopeTree()
            else:
                tree = index.EnvelopeTree(o.fill, max(1, int(0.4 * o.fill)), o.split, o.enlarge)
                for i, s in enumerate(self.seqs):
                    tree.insert(s, i)
            self.tree, self.flat = tree, index.FlatIndex(tree)
            self.batch = index.BatchIndex(self.flat, len(self.sym)) if self.seqs else None
        elif o.method == "sequence_scan":
            self.scan = index.Scan([index.Envelope.of(s) for s in self.seqs], len(self.sym))
        elif o.method in ("bottom_up", "top_down", "unshared"):
            rows_ = [(k, no, c) for k, t in enumerate(self.trees) for no, c in enumerate(pf.chains(t))]
            self.n_seq = [len(pf.chains(t)) for t in self.trees]
            wanted = state_values(self.trees) if o.values in ("state", "bloom") and o.method == "bottom_up" else None
            self.machine = automaton.build(rows_, "bottom_up" if o.method == "bottom_up" else "top_down", o.method != "unshared", o.axes, wanted, "bloom" if o.values == "bloom" else "exact")
            self.states = automaton.Batch(self.machine)
        elif o.method == "label_index":
            seen: dict[str, int] = {}
            by_entry = list(shared)
            for k, _ in refs:
                for x in set(by_entry[k]):
                    seen[x] = seen.get(x, 0) + 1
            self.by_label: dict[str, list[int]] = {}
            self.anyway: list[int] = []
            for k, t in enumerate(self.trees):
                own = [x for c in pf.chains(t) for x in ([c[-1][1]] if o.key == "leaf" else [y for _, y in c]) if x != "*"]
                if own:
                    self.by_label.setdefault(min(own, key=lambda x: (seen[x] if o.key == "rarest" else 0, x)), []).append(k)
                else:
                    self.anyway.append(k)

        # the index has its entries in its own order
        self.entry = np.array(self.flat.refs if o.method in ("envelope_sequential", "envelope_batch") else range(len(self.seqs)), np.int64)
        self.n_seq = np.array(self.n_seq, np.int64)
        self.lap("profile_index")

    def lap(self, stage: str) -> None:
        """Book the time since the last call."""
        now = time.perf_counter()
        self.clock[stage] += now - self._now
        self._now = now

    def distinct(self, b: DocBatch, there: np.ndarray) -> tuple[index.Documents, np.ndarray]:
        """Documents of different sequences, and which of them each document is; made once by methods that share it."""
        if self.made.get("batch") is not b:
            seqs, names = self.sequences(b), {}
            which = np.array([names.setdefault(seqs[i].tobytes(), len(names)) for i in there.tolist()], np.int64)
            self.made |= {"batch": b, "distinct": (index.Documents([np.frombuffer(x, np.int64) for x in names], len(self.sym)), which)}
        return self.made["distinct"]

    def sequences(self, b: DocBatch) -> list[np.ndarray]:
        """Documents' sequences in the profiles' symbols; labels that no profile has are left out."""
        if self.o.values == "leaf":
            out = []
            for i in range(b.n):
                labels, depths = with_values(*b.tree(i))
                out.append(np.array(sequence_of([self.sym.get(x, 0) for x in labels], depths), np.int64))
        else:
            flat, ends = b.sequences(b.symbols(self.sym.get))
            known = flat > 0
            flat, ends = flat[known], np.concatenate([[0], np.cumsum(known)])[ends].tolist()
            return [flat[lo:hi] for lo, hi in zip(ends, ends[1:])]
        return [s[s > 0] for s in out]

    def full(self, d: np.ndarray, entry: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(document, profile) pairs all of whose sequences hit."""
        entry = self.entry[entry]
        owner, at = ranges(self.ref_first[entry], self.ref_count[entry])
        return self.counted(d[owner], self.ref_profile[at], self.n_seq)

    def counted(self, d: np.ndarray, k: np.ndarray, need: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Pairs that occur as often as their profile needs, in order of documents; each sequence hits once at most."""
        one = need[k] == 1
        key, n = np.unique(d[~one] * max(1, len(self.trees)) + k[~one], return_counts=True)
        key = key[n == need[key % max(1, len(self.trees))]]
        d, k = np.concatenate([d[one], key // max(1, len(self.trees))]), np.concatenate([k[one], key % max(1, len(self.trees))])
        order = np.argsort(d.astype(np.uint16) if len(d) and d.max() < 1 << 16 else d, kind="stable")
        return d[order], k[order]

    def candidates(self, b: DocBatch, count: dict[str, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
        """(document, profile) pairs, in order of documents."""
        m, none = self.o.method, (np.zeros(0, np.int64),) * 2
        there = np.flatnonzero(b.sizes > 0)
        if not self.trees or not len(there):
            return none
        if m == "brute_force":
            return np.repeat(there, len(self.trees)), np.tile(np.arange(len(self.trees)), len(there))
        if m == "label_index":
            lists = [self.by_label.get(x, []) for x in b.names]
            flat, sizes = np.array([k for x in lists for k in x], np.int64), np.array([len(x) for x in lists], np.int64)
            has = np.unique(b.doc * len(b.names) + b.code)
            owner, at = ranges((np.cumsum(sizes) - sizes)[has % len(b.names)], sizes[has % len(b.names)])
            d, k = np.concatenate([(has // len(b.names))[owner], np.repeat(there, len(self.anyway))]), np.concatenate([flat[at], np.tile(np.array(self.anyway, np.int64), len(there))])
            order = np.argsort(d, kind="stable")
            return d[order], k[order]
        if m in ("bottom_up", "top_down", "unshared"):
            if not self.machine.values:
                at = b.symbols(self.states.names.get, self.states.names["*"])
                d, k, moves = self.states.run(b.doc, b.depth, b.parent, at, b.n)
                count["transitions"] += moves
                return self.counted(d, k, self.n_seq)
            d_out, k_out = [], []
            for i in there.tolist():
                found, moves = automaton.run(self.machine, *b.tree(i))
                count["transitions"][i] += moves
                d_out.append(np.full(len(found), i))
                k_out += [k for k, _ in found]
            return self.counted(np.concatenate(d_out), np.array(k_out, np.int64), self.n_seq)
        # documents of one sequence go down once; each counts its own descent
        distinct, which = self.distinct(b, there)
        self.lap("document_encoding")
        if m != "sequence_scan" and self.batch is None:
            return none
        if m == "sequence_scan":
            count["leaf_tests"][there] += len(self.seqs)
            d, e = self.scan.search(distinct)
        elif m == "envelope_sequential":
            d, e, visits, tests = self.batch.search(distinct)
        else:
            own = index.DocLevels(distinct, DOC_FILL)
            self.lap("document_index")
            d, e, visits, tests = self.batch.paired(own)
        if m == "envelope_sequential":
            count["visits"][there] += visits[which]
            count["leaf_tests"][there] += tests[which]
        elif m == "envelope_batch":
            _, lead = np.unique(which, return_index=True)
            count["visits"][there[lead]] += visits
            count["leaf_tests"][there[lead]] += tests
        d, k = self.full(d, e)
        n = np.bincount(d, minlength=len(distinct.docs))
        owner, at = ranges((np.cumsum(n) - n)[which], n[which])
        return there[owner], k[at]

    def verified(self, b: DocBatch, d: np.ndarray, k: np.ndarray) -> np.ndarray:
        """Which candidates are exact answers? An exact automaton has settled plain chains before."""
        self.lap("matching")
        if not self.o.exact:
            return np.ones(len(d), bool)
        ordered = self.o.semantics == "ordered"
        out = np.zeros(len(d), bool)
        if self.o.method in ("bottom_up", "top_down", "unshared") and self.o.axes == "exact":
            out |= self.plain[k] & ~(ordered & self.descends[k])
        one_by_one = ~out & (self.settler.alone[k] | (ordered & ~(self.plain[k] & ~self.descends[k])) | (b.levels > 63))
        rest = np.flatnonzero(~out & ~one_by_one)
        out[rest] = self.settler.holds(b, d[rest], k[rest])
        of, t = -1, None
        for i in np.flatnonzero(one_by_one).tolist():
            if d[i] != of:
                of, t = d[i], verify.Tree(*b.tree(int(d[i])))
            out[i] = (verify.matches_ordered if ordered else verify.matches)(self.trees[k[i]], t)
        self.lap("verification")
        return out


def tested(s: pf.Step) -> bool:
    return bool(s.tests) or any(map(tested, s.children))


def state_values(trees: list[pf.Step]) -> dict:
    """(profile, chain, step) -> the equality its step asks for."""
    out = {}
    for k, t in enumerate(trees):
        no = 0

        def go(s, depth, above, k=k):
            nonlocal no
            own = next((f"{'text' if a == 'text()' else a}={v}" for a, op, v in s.tests if op == "="), None)
            here = [*above, (depth, own)]
            if not s.children:
                for d, w in here:
                    if w is not None:
                        out[k, no, d] = w
                no += 1
            for c in s.children:
                go(c, depth + 1, here)

        go(t, 0, [])
    return out


def value_sequences(t: pf.Step) -> list[list[str]]:
    """Sequences that end in an equality, with the value as a leaf symbol under its step."""
    out = []

    def go(s, above):
        here = [*above, s.label]
        for a, op, v in s.tests:
            if op == "=" and not is_number(v):
                out.append([f"@{'text' if a == 'text()' else a}={v}", *[x for x in reversed(here) if x != "*"]])
        for c in s.children:
            go(c, here)

    go(t, [])
    return out


def is_number(v: str) -> bool:
    try:
        float(v)
        return len(str(v)) > 0 and str(int(float(v))) != v
    except ValueError:
        return False


def with_values(labels: list[str], depths: list[int], attrs: list[dict]) -> tuple[list[str], list[int]]:
    """Attribute and text values as leaf children, before a node's element children."""
    out_l, out_d = [], []
    for x, d, a in zip(labels, depths, attrs):
        out_l.append(x)
        out_d.append(d)
        for k in sorted(a):
            out_l.append(f"@{k}={a[k]}")
            out_d.append(d + 1)
    return out_l, out_d


def profile_blocks(profiles: DataFrame, size: int = PROFILE_BLOCK) -> Iterator[list[tuple[int, str]]]:
    """Active profiles in blocks of about `size`, each collected alone."""
    live = profiles.where("active") if "active" in profiles.columns else profiles
    live = live.select("profile_id", "xpath")
    n = live.count()
    blocks = max(1, -(-n // size))
    for k in range(blocks):
        part = live if blocks == 1 else live.where(F.pmod(F.xxhash64("profile_id"), F.lit(blocks)) == k)
        yield [(r[0], r[1]) for r in part.orderBy("profile_id").collect()]


def match(docs: DataFrame, profiles: DataFrame, measures: bool = False, rank: dict[str, int] | None = None, block: int = PROFILE_BLOCK, **options) -> DataFrame:
    """(doc_id, profile_id) of every match; with measures, one row per document of counters instead.

    docs: packed trees. Documents of equal labels, depths and values are matched once if dedup is set.
    """
    o = Options(**options)
    if o.method not in METHODS:
        raise ValueError(f"unknown method {o.method}")
    if rank is None and o.order != "alpha":
        rank = {r["label"]: r["sym"] for r in symbols(label_counts(docs), o.order).collect()}  # the tag vocabulary
    spark = docs.sparkSession
    ship_package(spark)
    if o.dedup:
        shape = F.struct("labels", "depths", F.transform("attrs", lambda a: F.array_sort(F.map_entries(a))))
        keyed = docs.withColumn("shape", F.sha2(F.to_json(F.struct(shape.alias("s"))), 256))
        firsts = keyed.groupBy("shape").agg(F.min("doc_id").alias("doc_id"), F.first("labels").alias("labels"), F.first("depths").alias("depths"), F.first("attrs").alias("attrs"))
        got = match(firsts, profiles, False, rank, block, **{**options, "dedup": False})
        members = keyed.select("shape", F.col("doc_id").alias("member"))
        return got.join(firsts.select("doc_id", "shape"), "doc_id").join(members, "shape").select(F.col("member").alias("doc_id"), "profile_id")
    out, blocks = None, 0
    for rows in profile_blocks(profiles, block):
        blocks += 1
        held = spark.sparkContext.broadcast(rows)  # `block` profiles, about

        def run(batches: Iterator[pa.RecordBatch], held=held, name=uuid.uuid4().hex) -> Iterator[pa.RecordBatch]:
            c = worker_state(name, lambda: Compiled(held.value, o, rank))  # compiled once for each worker
            ids = np.array(c.ids, np.int64)
            step = o.batch if o.method != "brute_force" else max(1, min(o.batch, PAIRS // max(1, len(ids))))
            for whole in batches:
                for at in range(0, whole.num_rows, step):
                    b = whole.slice(at, step)
                    keys, docs_ = b.column("doc_id"), DocBatch(b.column("labels"), b.column("depths"), b.column("attrs"))
                    count = {x: np.zeros(docs_.n, np.int64) for x in COUNTERS}
                    d, k = c.candidates(docs_, count)
                    hit = c.verified(docs_, d, k)
                    if measures:
                        count["candidates"], count["matches"] = np.bincount(d, minlength=docs_.n), np.bincount(d[hit], minlength=docs_.n)
                        yield pa.RecordBatch.from_arrays([keys, *[pa.array(count[x], pa.int64()) for x in COUNTERS]], ["doc_id", *COUNTERS])
                    else:
                        yield pa.RecordBatch.from_arrays([keys.take(pa.array(d[hit])), pa.array(ids[k[hit]])], ["doc_id", "profile_id"])

        schema = "doc_id long, " + (", ".join(f"{x} long" for x in COUNTERS) if measures else "profile_id long")
        part = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "labels", "depths", "attrs").mapInArrow(run, schema)
        out = part if out is None else out.unionByName(part)
    if measures and blocks > 1:
        out = out.groupBy("doc_id").agg(*[F.sum(x).alias(x) for x in COUNTERS])
    return out


def agreement(docs: DataFrame, profiles: DataFrame, methods: tuple[str, ...], block: int = PROFILE_BLOCK) -> DataFrame:
    """(method, n, differing): each method's answers, and how many of them or of the sequential envelope method's the other
    doesn't have. All methods answer a batch of documents where it lies, so no pair moves."""
    spark = docs.sparkSession
    ship_package(spark)
    out = spark.createDataFrame([(m, 0, 0) for m in methods], AGREEMENT)
    for rows in profile_blocks(profiles, block):
        held = spark.sparkContext.broadcast(rows)  # `block` profiles, about

        def run(batches: Iterator[pa.RecordBatch], held=held, name=uuid.uuid4().hex) -> Iterator[pa.RecordBatch]:
            def make() -> list[Compiled]:
                first = Compiled(held.value, Options())
                return [first, *[Compiled(held.value, Options(method=m), like=first) for m in methods]]

            compiled = worker_state(name, make)
            n, differing = (np.zeros(len(methods), np.int64) for _ in range(2))
            for whole in batches:
                for at in range(0, whole.num_rows, compiled[0].o.batch):
                    b = whole.slice(at, compiled[0].o.batch)
                    docs_ = DocBatch(b.column("labels"), b.column("depths"), b.column("attrs"))
                    found = []
                    for c in compiled:
                        d, k = c.candidates(docs_, {x: np.zeros(docs_.n, np.int64) for x in COUNTERS})
                        hit = c.verified(docs_, d, k)
                        found.append(np.sort(d[hit] * max(1, len(c.ids)) + k[hit]))
                    for i, keys in enumerate(found[1:]):
                        n[i] += len(keys)
                        differing[i] += 0 if np.array_equal(keys, found[0]) else len(np.setxor1d(keys, found[0]))
            yield pa.RecordBatch.from_arrays([pa.array(methods), pa.array(n), pa.array(differing)], ["method", "n", "differing"])

        out = out.unionByName(docs.select("labels", "depths", "attrs").mapInArrow(run, AGREEMENT))
    return out.groupBy("method").agg(F.sum("n").alias("n"), F.sum("differing").alias("differing"))


def tally(docs: DataFrame, profiles: DataFrame, block: int = PROFILE_BLOCK, **options) -> DataFrame:
    """One row (docs, profiles, n): distinct documents and profiles of match(docs, profiles), and its number of rows.

    Profiles of one text are matched once and count as often as they are there. Tasks hand on their matched documents and a
    number for each text, not the pairs.
    """
    o, spark = Options(**options), docs.sparkSession
    ship_package(spark)
    live = (profiles.where("active") if "active" in profiles.columns else profiles).select("profile_id", "xpath")
    texts = on_disk(live.groupBy("xpath").agg(F.min("profile_id").alias("profile_id")), "profile-texts", small=True)
    out = None
    for rows in profile_blocks(texts, block):
        held = spark.sparkContext.broadcast(list(dict.fromkeys(x for _, x in rows)))  # `block` texts, about

        def run(batches: Iterator[pa.RecordBatch], held=held, name=uuid.uuid4().hex) -> Iterator[pa.RecordBatch]:
            c = worker_state(name, lambda: Compiled(list(enumerate(held.value)), o))
            n = np.zeros(len(c.ids), np.int64)
            for whole in batches:
                for at in range(0, whole.num_rows, o.batch):
                    b = whole.slice(at, o.batch)
                    docs_ = DocBatch(b.column("labels"), b.column("depths"), b.column("attrs"))
                    d, k = c.candidates(docs_, {x: np.zeros(docs_.n, np.int64) for x in COUNTERS})
                    hit = c.verified(docs_, d, k)
                    n += np.bincount(k[hit], minlength=len(n))
                    keys = b.column("doc_id").take(pa.array(np.unique(d[hit])))
                    yield pa.RecordBatch.from_arrays([keys, pa.nulls(len(keys), pa.string()), pa.array(np.ones(len(keys), np.int64))], ["doc_id", "xpath", "n"])
            at = np.flatnonzero(n)
            yield pa.RecordBatch.from_arrays([pa.nulls(len(at), pa.int64()), pa.array([held.value[i] for i in at.tolist()], pa.string()), pa.array(n[at])], ["doc_id", "xpath", "n"])

        part = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "labels", "depths", "attrs").mapInArrow(run, "doc_id long, xpath string, n long")
        out = part if out is None else out.unionByName(part)
    out = on_disk(out, "tally", small=True)
    hits = out.where("xpath IS NOT NULL").groupBy("xpath").agg(F.sum("n").alias("hits")).join(live, "xpath")
    matched = out.where("xpath IS NULL").agg(F.count_distinct("doc_id").alias("docs"))
    return matched.crossJoin(hits.agg(F.count_distinct("profile_id").alias("profiles"), F.coalesce(F.sum("hits"), F.lit(0).cast("long")).alias("n")))  # one row each


def stage_seconds(docs: DataFrame, profiles: DataFrame, **options) -> DataFrame:
    """(stage, seconds) of a match, summed over its tasks: what each of STAGES takes, without Spark's own share."""
    o = Options(**options)
    spark = docs.sparkSession
    ship_package(spark)
    out = None
    for rows in profile_blocks(profiles):
        held = spark.sparkContext.broadcast(rows)  # a block of profiles

        def run(batches: Iterator[pa.RecordBatch], held=held) -> Iterator[pa.RecordBatch]:
            c = Compiled(held.value, o)
            for whole in batches:
                for at in range(0, whole.num_rows, o.batch):
                    b = whole.slice(at, o.batch)
                    c._now = time.perf_counter()
                    docs_ = DocBatch(b.column("labels"), b.column("depths"), b.column("attrs"))
                    c.lap("reading")
                    c.verified(docs_, *c.candidates(docs_, {x: np.zeros(docs_.n, np.int64) for x in COUNTERS}))
            yield pa.RecordBatch.from_arrays([pa.array(list(c.clock)), pa.array(list(c.clock.values()))], ["stage", "seconds"])

        part = docs.select("labels", "depths", "attrs").mapInArrow(run, "stage string, seconds double")
        out = part if out is None else out.unionByName(part)
    return out.groupBy("stage").agg(F.sum("seconds").alias("seconds")) if out is not None else spark.createDataFrame([], "stage string, seconds double")


def route(matches: DataFrame, profiles: DataFrame) -> DataFrame:
    """(doc_id, destination): one delivery per document and destination."""
    return matches.join(profiles.select("profile_id", "destination"), "profile_id").select("doc_id", "destination").distinct()


def envelope_native(docs: DataFrame, doc_seqs: DataFrame, entries: DataFrame, nodes: DataFrame, height: int, n_chains: DataFrame) -> DataFrame:
    """Candidates (doc_id, profile_id) by joins down the index tables; the frontier holds only what the level above let pass.

    doc_seqs(doc_id, seq), entries(profile_id, chain_no, seq, node_id), nodes(level, node_id, parent_id, lo, hi, min_len).
    """
    front = reach(doc_seqs, nodes, height)
    shared = entries.groupBy("node_id", F.col("seq").alias("own")).agg(F.collect_list(F.struct("profile_id", "chain_no")).alias("refs"))  # equal sequences are tested once
    hit = front.join(shared, "node_id").where(has_ends(F.col("own"), F.col("seq")) & is_subsequence(F.col("own"), F.col("seq"))).select("doc_id", F.inline("refs"))
    got = hit.groupBy("doc_id", "profile_id").agg(F.count_distinct("chain_no").alias("n"))
    return got.join(n_chains, "profile_id").where("n = chains").select("doc_id", "profile_id")


def by_patterns(texts: DataFrame, chains: DataFrame, leaves: DataFrame | None = None) -> DataFrame:
    """Candidates (doc_id, profile_id) by string patterns: texts(doc_id, s) and chains(profile_id, pattern, ...).

    With leaves(node_id, pat) and a node_id on the chains, patterns are looked at only below the leaves that hit. A text
    meets each distinct pattern once, PATTERNS of them in a scan, and no row of it moves unless there are more.
    """
    asked: dict[int, list[str]] = {}
    for r in chains.orderBy("profile_id", "pattern").collect():  # profile side
        asked.setdefault(r["profile_id"], []).append(r["pattern"])
    number = {x: i for i, x in enumerate(sorted({x for own in asked.values() for x in own}))}
    if leaves is None:
        groups = [(None, list(number))]
    else:
        below: dict[int, set[str]] = {}
        for r in chains.select("node_id", "pattern").collect():
            below.setdefault(r["node_id"], set()).add(r["pattern"])
        groups = [(r["pat"], sorted(below[r["node_id"]])) for r in leaves.collect() if r["node_id"] in below]
    parts: list[list] = [[]]
    for top, own in groups:
        for at in range(0, len(own), PATTERNS):
            if sum(len(x) for _, x in parts[-1]) + len(own[at : at + PATTERNS]) > PATTERNS:
                parts.append([])
            parts[-1].append((top, own[at : at + PATTERNS]))
    hits = None
    for part in parts:
        cols = [held(F.col("s"), [(number[x], x) for x in own]) if top is None else F.when(F.col("s").rlike(top), held(F.col("s"), [(number[x], x) for x in own])).otherwise(F.expr("cast(array() AS array<int>)")) for top, own in part]
        one = texts.select("doc_id", F.array_distinct(F.flatten(F.array(*cols))).alias("hits")) if cols else texts.select("doc_id", F.expr("cast(array() AS array<int>)").alias("hits"))
        hits = one if hits is None else hits.unionByName(one)
    if len(parts) > 1:
        hits = hits.groupBy("doc_id").agg(F.array_distinct(F.flatten(F.collect_list("hits"))).alias("hits"))
    # profiles of the same patterns go together; those of several patterns have numbers of their own
    sets: dict[tuple[int, ...], int] = {(i,): i for i in number.values()}
    refs = [(p, sets.setdefault(tuple(sorted({number[x] for x in own})), len(sets))) for p, own in asked.items()]
    several = [F.when(F.forall(F.array(*map(F.lit, k)), lambda x: F.array_contains("hits", x)), F.lit(i)) for k, i in sets.items() if len(k) > 1]
    every = F.concat("hits", F.array_compact(F.array(*several))) if several else F.col("hits")
    refs = texts.sparkSession.createDataFrame(refs, "profile_id long, k int")
    return hits.select("doc_id", F.explode(every).alias("k")).join(F.broadcast(refs), "k").select("doc_id", "profile_id")  # a block of profiles


def relational(nodes: DataFrame, chain_steps: DataFrame) -> DataFrame:
    """Matches of chain profiles by joins of node and step tables, a round for each step.

    nodes: doc_id, pre, last, parent_pre, label, attrs. chain_steps: profile_id, chain_no, step_no, axis, label, and tests if
    conditions are asked for (profiles.TESTED_STEP). Steps of one label and the same conditions are one kind, which goes by
    the label, with its conditions behind it; nodes meet their kinds once, where conditions are settled, and are written
    down with the kinds' codes. Chains that begin alike are one state while they do. A state that ends a chain is also
    carried on under its negative number, at the root, so each round is made from the last one alone. Rounds lie dealt by
    document; every second one is written down, as a task has memory for few sorts at a time.
    """
    from pyspark.sql import Window as W

    if "tests" not in chain_steps.columns:
        chain_steps = chain_steps.withColumn("tests", F.expr("cast(array() AS array<struct<name:string,op:string,value:string>>)"))
    kind = F.when(F.size("tests") > 0, F.concat("label", F.to_json("tests"))).otherwise(F.col("label"))
    chain_steps = chain_steps.select("profile_id", "chain_no", "step_no", "axis", F.col("label").alias("asked"), "tests", kind.alias("label"))
    longest = chain_steps.agg(F.max("step_no")).first()[0]
    if longest is None:
        return nodes.sparkSession.createDataFrame([], "doc_id long, profile_id long")
    edges = on_disk(automaton.tables(chain_steps, "top_down"), "edges", small=True)
    number = lambda c, name: edges.select(c).distinct().select(c, F.row_number().over(W.orderBy(c)).alias(name))  # noqa: E731  # the profiles' prefixes and labels
    states, codes = number("dst", "to"), on_disk(number("label", "code"), "codes", small=True)
    ends = on_disk(automaton.final_states(chain_steps, "top_down").join(states, F.col("state") == F.col("dst")).select("profile_id", "chain_no", F.col("to").alias("end")), "ends", small=True)
    moves = edges.join(codes, "label").join(states, "dst").join(states.toDF("src", "from"), "src", "left").select(F.coalesce("from", F.lit(0)).alias("from"), "axis", "code", "to")
    for way in (1, -1):
        moves = moves.unionByName(ends.select("end").distinct().select((way * F.col("end")).alias("from"), F.lit(".").alias("axis"), F.lit(0).alias("code"), (-F.col("end")).alias("to")))
    moves = on_disk(moves, "moves", small=True)
    kinds = on_disk(chain_steps.select("label", "asked", "tests").distinct().join(codes, "label").select("asked", "tests", "code"), "kinds", small=True)
    plain = kinds.where("size(tests) > 0").isEmpty()
    meets = F.col("label") == F.col("asked")
    node = nodes.join(F.broadcast(kinds), meets if plain else meets & test_holds(), "left").where("code IS NOT NULL OR pre = 0")  # the profiles' kinds of steps
    node = on_disk(node.select("doc_id", F.col("pre").alias("p"), F.col("last").alias("l"), F.col("parent_pre").alias("u"), F.coalesce("code", F.lit(0)).alias("code")), "node-codes")
    first = node.join(F.broadcast(moves.where("from = 0")), "code").where("axis = '//' OR u IS NULL")  # the profiles' first steps
    reached = first.select("doc_id", F.col("to").alias("state"), F.col("p").alias("pre"), F.col("l").alias("last"))
    onward = F.broadcast(moves.where("from != 0").withColumnRenamed("from", "state"))  # the profiles' prefixes
    for k in range(longest):
        met = reached.join(node, "doc_id").where("p >= pre AND p <= last").withColumn("code", F.expr("if(p = pre, 0, code)"))
        met = met.join(onward, ["state", "code"]).where("axis != '/' OR u = pre")
        at = lambda c: F.when(F.col("axis") == ".", 0).otherwise(F.col(c))
        reached = met.select("doc_id", F.col("to").alias("state"), at("p").alias("pre"), at("l").alias("last")).distinct()
        if k % 2:
            reached = on_disk(reached, "reached")
    ended = reached.join(F.broadcast(ends), F.abs("state") == F.col("end"))  # the profiles' chains
    chains = chain_steps.groupBy("profile_id").agg(F.count_distinct("chain_no").alias("chains"))
    got = ended.select("doc_id", "profile_id", "chain_no").distinct().groupBy("doc_id", "profile_id").agg(F.count("*").alias("n"))
    return got.join(F.broadcast(chains), "profile_id").where("n = chains").select("doc_id", "profile_id")  # a number for each profile


def relational_automaton(nodes: DataFrame, chain_steps: DataFrame) -> DataFrame:
    """Matches of chain profiles by the shared bottom-up automaton as a transition table: a round of joins takes every
    reached (node, state) to its parent ('/') or to all nodes above it ('//'). Conditions aren't looked at."""
    moves = automaton.tables(chain_steps).select(F.col("src"), "axis", F.col("label").alias("move"), "dst")
    finals = automaton.final_states(chain_steps)
    longest = chain_steps.agg(F.max("step_no")).first()[0]
    node = nodes.select("doc_id", "pre", "last", "parent_pre", "label")
    reached = node.join(moves.where("src = ''"), F.col("label") == F.col("move")).select("doc_id", "pre", "parent_pre", F.col("dst").alias("state"))
    out = None
    for k in range((longest if longest is not None else -1) + 1):
        found = reached.join(finals, "state").where("NOT rooted OR pre = 0").select("doc_id", "profile_id", "chain_no")
        out = found if out is None else out.unionByName(found)
        if k < longest:
            ready = reached.join(moves.where("src != ''"), F.col("state") == F.col("src")).select("doc_id", F.col("pre").alias("low"), F.col("parent_pre").alias("up"), "axis", F.col("move").alias("label"), "dst")
            above = ready.join(node, ["doc_id", "label"]).where("if(axis = '/', pre = up, pre < low AND low <= last)")
            reached = on_disk(above.select("doc_id", "pre", "parent_pre", F.col("dst").alias("state")).distinct(), "reached", small=True)
    if out is None:
        return nodes.sparkSession.createDataFrame([], "doc_id long, profile_id long")
    chains = chain_steps.groupBy("profile_id").agg(F.count_distinct("chain_no").alias("chains"))
    got = out.groupBy("doc_id", "profile_id").agg(F.count_distinct("chain_no").alias("n"))
    return got.join(chains, "profile_id").where("n = chains").select("doc_id", "profile_id")


def test_holds(attrs: str = "attrs", tests: str = "tests"):
    """Do a node's values pass all conditions? Numbers compare as numbers where both sides are."""
    have = f"{attrs}[if(t.name = 'text()', 'text', t.name)]"
    a, b = f"try_cast({have} AS double)", "try_cast(t.value AS double)"
    order = f"CASE WHEN {a} IS NOT NULL AND {b} IS NOT NULL THEN CASE WHEN {a} < {b} THEN -1 WHEN {a} > {b} THEN 1 ELSE 0 END WHEN {have} < t.value THEN -1 WHEN {have} > t.value THEN 1 ELSE 0 END"
    one = f"CASE t.op WHEN '' THEN true WHEN '=' THEN {order} = 0 WHEN '!=' THEN {order} != 0 WHEN '<' THEN {order} < 0 WHEN '<=' THEN {order} <= 0 WHEN '>' THEN {order} > 0 ELSE {order} >= 0 END"
    return F.expr(f"forall({tests}, t -> {have} IS NOT NULL AND {one})")


def verify_native(candidates: DataFrame, nodes: DataFrame, profile_nodes: DataFrame) -> DataFrame:
    """candidates(doc_id, profile_id) that hold, without Python: from the profiles' lowest steps up, the nodes at which a
    step and all below it hold. nodes: trees.explode_nodes; profile_nodes: profiles.PROFILE_NODE.

    Steps that ask for the same label and conditions are one kind. Nodes meet the kinds in a broadcast join, so of a node
    four numbers move for each kind it is of, once, to its document's candidates; steps then meet by node intervals where
    the document lies, and no row for a (candidate, step, node) is ever made to move.
    """
    from pyspark.sql import Window as W

    steps = on_disk(profile_nodes.withColumn("kind", F.dense_rank().over(W.orderBy("label", "tests"))), "steps", small=True)  # the profiles' steps
    if steps.isEmpty():
        return candidates.select("doc_id", "profile_id").limit(0)
    kids = steps.where("qparent IS NOT NULL").groupBy("profile_id", F.col("qparent").alias("q")).agg(F.collect_list(F.struct((F.col("q") - F.col("qparent") - 1).alias("at"), "axis")).alias("kids"))
    shape = F.sort_array(F.collect_list(F.struct("q", "kind", "axis", "kids")), asc=False).alias("shape")  # a step's own steps come before it
    shapes = on_disk(steps.join(kids, ["profile_id", "q"], "left").groupBy("profile_id").agg(shape), "shapes", small=True)
    kinds = on_disk(steps.select("kind", F.col("label").alias("asked"), "tests").distinct(), "kinds", small=True)
    met = nodes.join(F.broadcast(kinds.where("asked != '*'")), F.col("label") == F.col("asked"))  # the profiles' kinds of steps
    if not (free := kinds.where("asked = '*'")).isEmpty():
        met = met.unionByName(nodes.crossJoin(F.broadcast(free)))
    met = met.where(test_holds()).select("doc_id", "kind", F.col("pre").alias("p"), F.col("last").alias("l"), F.col("parent_pre").alias("u")).repartition("doc_id")
    places = met.groupBy("doc_id", "kind").agg(F.collect_list(F.struct("p", "l", "u")).alias("places"))
    places = places.groupBy("doc_id").agg(F.map_from_entries(F.collect_list(F.struct("kind", "places"))).alias("places"))
    asked = candidates.groupBy("doc_id").agg(F.collect_set("profile_id").alias("asked"))
    both = asked.join(places, "doc_id").select("doc_id", "places", F.explode("asked").alias("profile_id")).join(F.broadcast(shapes), "profile_id")
    none = "cast(array() AS array<struct<p:int,l:int,u:int>>)"
    below = "exists(done[c.at], m -> if(c.axis = '/', m.u <=> n.p, m.p > n.p AND m.p <= n.l))"
    own = f"filter(coalesce(places[s.kind], {none}), n -> s.kids IS NULL OR forall(s.kids, c -> {below}))"
    tops = F.expr(f"aggregate(shape, array({none}), (done, s) -> concat(array({own}), done))[0]")
    rooted = F.expr("shape[size(shape) - 1].axis = '/'")
    return both.where(F.exists(tops, lambda n: ~rooted | (n["p"] == 0))).select("doc_id", "profile_id")


def match_partitioned(docs: DataFrame, profiles: DataFrame, part: int = 10_000, shares: int = 8, exact: bool = True) -> DataFrame:
    """(doc_id, profile_id) with the index in parts of `part` entries, none of them on the driver.

    The levels above the parts are tables, which documents go down by joins; only (document, part) rows that pass a
    part's envelope move. A task holds one part and searches the documents that reach it; a part is repeated for
    `shares` shares of them, so one that all documents reach isn't one task's. Candidates meet their documents and
    profiles again to be verified.
    """
    spark = docs.sparkSession
    steps = pf.parsed(profiles.where("active") if "active" in profiles.columns else profiles)
    way = F.sort_array(F.collect_list(F.struct((-F.col("step_no")).alias("k"), "label")))
    chains = steps.groupBy("profile_id", "chain_no").agg(F.transform(F.filter(way, lambda x: x["label"] != "*"), lambda x: x["label"]).alias("seq"))
    chains = on_disk(chains, "part-chains")
    words = sorted(r[0] for r in chains.select(F.explode("seq")).distinct().collect())  # the profiles' tag vocabulary
    sym = {x: i + 1 for i, x in enumerate(words)}
    numbered = as_symbols(chains, sym).withColumn("entry_id", F.xxhash64("profile_id", "chain_no"))
    nodes, entries, height = index.bulk_tables(numbered, part)
    nodes, entries = on_disk(nodes, "part-nodes"), on_disk(entries, "part-entries")
    seqs = as_symbols(lps(docs), sym).select("doc_id", F.filter("seq", lambda s: s > 0).alias("seq"))
    front = reach(seqs, nodes, height)
    asks = front.select("node_id", F.pmod(F.xxhash64("doc_id"), F.lit(shares)).cast("int").alias("share"), F.lit(1).alias("asks"), F.col("doc_id").alias("id"), F.lit(0).alias("chain_no"), "seq")
    held = entries.select("node_id", F.explode(F.sequence(F.lit(0), F.lit(shares - 1))).alias("share"), F.lit(0).alias("asks"), F.col("profile_id").alias("id"), "chain_no", "seq")
    n_symbols = len(sym)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, own, found = None, [], None
        for b in (b.slice(at, 2000) for b in batches for at in range(0, b.num_rows, 2000)):
            rows, out = b.to_pydict(), ([], [], [])
            i, n = 0, b.num_rows
            while i < n:
                key = rows["node_id"][i], rows["share"][i], rows["asks"][i]
                j = i
                while j < n and (rows["node_id"][j], rows["share"][j], rows["asks"][j]) == key:
                    j += 1
                if key[:2] != now:
                    now, own, found = key[:2], [], None
                if key[2] == 0:
                    own += zip(rows["id"][i:j], rows["chain_no"][i:j], rows["seq"][i:j])
                elif own:
                    if found is None:
                        found = index.BatchIndex(index.FlatIndex(index.packed_tree([x[2] for x in own], list(range(len(own))))), n_symbols)
                        entry = found.flat.refs
                    d, e, _, _ = found.search([np.array(x, np.int64) for x in rows["seq"][i:j]])
                    hits = [own[entry[x]] for x in e.tolist()]
                    out[0].extend([rows["id"][i + x] for x in d.tolist()])
                    out[1].extend([x[0] for x in hits])
                    out[2].extend([x[1] for x in hits])
                i = j
            yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.int64()), pa.array(out[1], pa.int64()), pa.array(out[2], pa.int32())], ["doc_id", "profile_id", "chain_no"])

    dealt = held.unionByName(asks).repartition("node_id", "share").sortWithinPartitions("node_id", "share", "asks")
    hits = dealt.mapInArrow(run, "doc_id long, profile_id long, chain_no int")
    full = hits.groupBy("doc_id", "profile_id").agg(F.count("*").alias("n")).join(chains.groupBy("profile_id").agg(F.count("*").alias("chains")), "profile_id").where("n = chains").select("doc_id", "profile_id")
    return verified_by_documents(docs, profiles, full) if exact else full


def reach(seqs: DataFrame, nodes: DataFrame, height: int) -> DataFrame:
    """(doc_id, seq, node_id): the lowest nodes whose envelopes, and all above them, a sequence passes."""
    top = F.broadcast(nodes.where(F.col("level") == height - 1).select("node_id", "lo", "hi", "min_len"))  # the root
    front = seqs.join(top, envelope_hits(F.col("lo"), F.col("hi"), F.col("min_len"), F.col("seq"))).select("doc_id", "seq", "node_id")
    for level in range(height - 2, -1, -1):
        below = nodes.where(F.col("level") == level).select(F.col("node_id").alias("child"), F.col("parent_id").alias("node_id"), "lo", "hi", "min_len")
        front = front.join(below, "node_id").where(envelope_hits(F.col("lo"), F.col("hi"), F.col("min_len"), F.col("seq"))).select("doc_id", "seq", F.col("child").alias("node_id"))
    return front


def verified_by_documents(docs: DataFrame, profiles: DataFrame, candidates: DataFrame) -> DataFrame:
    """candidates(doc_id, profile_id) that hold; each document meets its candidates' profiles, in lists of up to 5,000."""
    ship_package(docs.sparkSession)
    lists = candidates.join(profiles.select("profile_id", "xpath"), "profile_id").withColumn("share", F.pmod(F.xxhash64("profile_id"), F.lit(16)))
    lists = lists.groupBy("doc_id", "share").agg(F.collect_list(F.struct("profile_id", "xpath")).alias("asked"))
    both = docs.select("doc_id", "labels", "depths", "attrs").join(lists, "doc_id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in (b.slice(at, 500) for b in batches for at in range(0, b.num_rows, 500)):
            asked = b.column("asked").to_pylist()
            names = {x["profile_id"]: x["xpath"] for row in asked for x in row}
            c = Compiled(list(names.items()), Options(method="brute_force"))
            number = {p: i for i, p in enumerate(names)}
            d = np.repeat(np.arange(len(asked)), [len(x) for x in asked])
            k = np.array([number[x["profile_id"]] for row in asked for x in row], np.int64)
            hit = c.verified(DocBatch(b.column("labels"), b.column("depths"), b.column("attrs")), d, k)
            yield pa.RecordBatch.from_arrays([b.column("doc_id").take(pa.array(d[hit])), pa.array(np.array(c.ids, np.int64)[k[hit]])], ["doc_id", "profile_id"])

    return both.mapInArrow(run, "doc_id long, profile_id long")


def _chain_window():
    from pyspark.sql import Window as W

    return W.partitionBy("profile_id", "chain_no")


def topics(messages: DataFrame, subscriptions: DataFrame) -> DataFrame:
    """Topic-based predecessor: messages(doc_id, topic), subscriptions(profile_id, topic)."""
    return messages.join(subscriptions, "topic").select("doc_id", "profile_id")


def predicates(messages: DataFrame, subscriptions: DataFrame) -> DataFrame:
    """Predicate-based predecessor: conjunctions of a type and a value range over flat messages."""
    return messages.join(subscriptions, "topic").where("value >= at_least AND value < below").select("doc_id", "profile_id")
