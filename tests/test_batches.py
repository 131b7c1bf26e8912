"""Batches of documents as arrays against the one-tree functions; the partitioned index and native verification."""

import random

import numpy as np
import pyarrow as pa
import pytest

from test_trees_and_profiles import random_profile, random_tree
from twigsieve.operators import filters, index, profiles as pf, trees, verify
from twigsieve.operators.columns import DocBatch
from twigsieve.operators.encode import parents_of, sequence_of
from twigsieve.operators.settle import Settler

PACKED = "doc_id long, family int, labels array<string>, depths array<int>, attrs array<map<string,string>>"


def corpus(seed, n=60):
    rng = random.Random(seed)
    docs = [random_tree(rng, rng.randint(1, 14)) for _ in range(n)]
    attrs = [[{"k": str(rng.randint(0, 3))} if rng.random() < 0.5 else {} for _ in labels] for labels, _ in docs]
    asks = []
    for _ in range(60):
        x = random_profile(rng)
        asks.append(x + f"[@k{rng.choice(['=', '!=', '<', '>='])}{rng.randint(0, 3)}]" if rng.random() < 0.4 and not x.endswith("]") else x)
    return docs, attrs, asks


def batch_of(docs, attrs):
    maps = pa.list_(pa.map_(pa.string(), pa.string()))
    return DocBatch(pa.array([x for x, _ in docs], pa.list_(pa.string())), pa.array([d for _, d in docs], pa.list_(pa.int32())), pa.array([[list(a.items()) for a in y] for y in attrs], maps))


def frame(spark, docs, attrs):
    return spark.createDataFrame([(i, 0, x, d, a) for i, ((x, d), a) in enumerate(zip(docs, attrs))], PACKED)


@pytest.mark.parametrize("seed", range(4))
def test_arrays_equal_single_trees(seed):
    docs, attrs, _ = corpus(seed)
    docs, attrs = [*docs[:5], ([], []), *docs[5:]], [*attrs[:5], [], *attrs[5:]]
    b = batch_of(docs, attrs)
    sym = {x: i + 1 for i, x in enumerate(b.names)}
    flat, ends = b.sequences(b.symbols(sym.get))
    for i, (labels, depths) in enumerate(docs):
        lo, hi = int(b.starts[i]), int(b.starts[i] + b.sizes[i])
        assert b.tree(i) == (labels, depths, attrs[i])
        assert np.where(b.parent[lo:hi] >= 0, b.parent[lo:hi] - lo, -1).tolist() == parents_of(np.array(depths, int)).tolist()
        assert (b.last[lo:hi] - lo).tolist() == verify.Tree(labels, depths, attrs[i]).last.tolist()
        assert flat[ends[i] : ends[i + 1]].tolist() == sequence_of([sym[x] for x in labels], depths)


@pytest.mark.parametrize("seed", range(6))
def test_settled_at_once_equals_one_by_one(seed):
    docs, attrs, asks = corpus(seed)
    b, roots = batch_of(docs, attrs), [pf.parse(x) for x in asks]
    s = Settler(roots)
    d, k = np.repeat(np.arange(len(docs)), len(asks)), np.tile(np.arange(len(asks)), len(docs))
    rest = ~s.alone[k]
    got = s.holds(b, d[rest], k[rest])
    want = [verify.matches(roots[y], verify.Tree(*b.tree(int(x)))) for x, y in zip(d[rest], k[rest])]
    assert got.tolist() == want and sum(want) > 50 and rest.sum() > 0.8 * len(rest)


@pytest.mark.parametrize("seed", range(5))
def test_both_trees_together_equal_one_by_one(seed):
    rng = random.Random(seed)
    seqs = [[rng.randint(1, 9) for _ in range(rng.randint(0, 5))] for _ in range(150)]
    docs = [np.array([rng.randint(1, 9) for _ in range(rng.randint(0, 20))], np.int64) for _ in range(77)]
    found = index.BatchIndex(index.FlatIndex(index.packed_tree(seqs, list(range(len(seqs))), 4)), 9)
    a, b = found.search(docs), found.paired(index.DocLevels(docs, 4))
    pairs = lambda x: set(zip(x[0].tolist(), [found.flat.refs[e] for e in x[1].tolist()]))

    def inside(s, d):
        at = iter(d)
        return all(any(x == y for y in at) for x in s)

    assert pairs(a) == pairs(b) == {(i, j) for i, d in enumerate(docs) for j, s in enumerate(seqs) if inside(s, d.tolist())}
    assert (b[2] + b[3]).sum() > 0 and len(a[2]) == len(b[2]) == len(docs)


def test_partitioned_index_and_native_verification(spark):
    docs, attrs, asks = corpus(11)
    df, profs = frame(spark, docs, attrs), spark.createDataFrame(list(enumerate(asks)), "profile_id long, xpath string")
    want = set(map(tuple, filters.match(df, profs, method="brute_force").collect()))
    for part in (7, 1000):
        got = list(map(tuple, filters.match_partitioned(df, profs, part=part, shares=2).collect()))
        assert len(got) == len(set(got)) and set(got) == want
    candidates = filters.match(df, profs, exact=False)
    native = filters.verify_native(candidates, trees.explode_nodes(df), pf.parsed(profs, pf.node_rows, pf.PROFILE_NODE))
    assert set(map(tuple, native.collect())) == want
    none = spark.createDataFrame([], "profile_id long, xpath string")
    assert filters.match_partitioned(df.limit(0), profs).count() == 0
    assert filters.match(df, none).count() == 0


def test_native_verification_moves_nodes_once(spark):
    docs, attrs, asks = corpus(12)
    docs, attrs = [*docs, (["b", "a"], [0, 1]), (["a", "b"], [0, 1])], [*attrs, [{}, {}], [{"k": "2"}, {}]]
    asks = [*asks, "//a/b", "/b", "//*/b", "/a[@k>1]//b", "//zz"]
    df, profs = frame(spark, docs, attrs), spark.createDataFrame(list(enumerate(asks)), "profile_id long, xpath string")
    want = set(map(tuple, filters.match(df, profs, method="brute_force").collect()))
    every = [(d, p) for d in (*range(len(docs)), 10**6, None) for p in (*range(len(asks)), 10**6)]
    nodes, steps = trees.explode_nodes(df), pf.parsed(profs, pf.node_rows, pf.PROFILE_NODE)
    native = filters.verify_native(spark.createDataFrame(every + every[:50], "doc_id long, profile_id long"), nodes, steps)
    got = list(map(tuple, native.collect()))
    assert len(got) == len(set(got)) and set(got) == want
    plan = native._jdf.queryExecution().executedPlan().toString().split("== Initial Plan ==")[-1]
    assert plan.count("Exchange hashpartitioning") == 2  # the candidates and the nodes, once each
    assert filters.verify_native(spark.createDataFrame(every, "doc_id long, profile_id long"), nodes, steps.limit(0)).count() == 0


def test_partitioned_index_reads_documents_once_for_candidates(spark):
    from twigsieve.runtime import on_disk

    docs, attrs, asks = corpus(3)
    df, profs = on_disk(frame(spark, docs, attrs), "plan-docs"), spark.createDataFrame(list(enumerate(asks)), "profile_id long, xpath string")
    plan = filters.match_partitioned(df, profs, part=5, exact=False)._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("plan-docs") <= 1 and sum("labels" in line and "Relation" in line for line in plan.split("\n")) == 1


def test_counters_are_by_document_over_blocks(spark):
    docs, attrs, asks = corpus(5)
    df, profs = frame(spark, docs, attrs), spark.createDataFrame(list(enumerate(asks)), "profile_id long, xpath string")
    one = {r.doc_id: r.matches for r in filters.match(df, profs, measures=True).collect()}
    many = filters.match(df, profs, measures=True, block=7).collect()
    assert len(many) == len(docs) and {r.doc_id: r.matches for r in many} == one
    stages = {r.stage: r.seconds for r in filters.stage_seconds(df, profs, method="envelope_batch").collect()}
    assert set(stages) == set(filters.STAGES) and stages["matching"] > 0
