"""Automata, filters, verification, sources, registry, streams and plans."""

import random

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from test_trees_and_profiles import random_profile, random_tree, tree
from twigsieve.functions import match as fm
from twigsieve.operators import automaton, encode, filters, index, manager, profiles as pf, trees, verify
from twigsieve.operators.columns import DocBatch
from twigsieve.plans import catalog
from twigsieve.sources import xml

SF = "/root/testdata/sf0.001"
PACKED = "doc_id long, family int, labels array<string>, depths array<int>, attrs array<map<string,string>>"


def frame(spark, docs):
    return spark.createDataFrame([(i, 0, x, d, [{} for _ in x]) for i, (x, d) in enumerate(docs)], PACKED)


def test_fewer_transitions_bottom_up():
    chain = [(0, 0, pf.chains(pf.parse("//a/b/c/d"))[0])]
    for doc, top, bottom in (("r(" + ",".join(["a(b(c))"] * 10) + ",a(b(c(d))))", 34, 4), ("r(a(" + ",".join(["b(c)"] * 10) + ",b(c(d))))", 24, 4)):
        labels, depths = tree(doc)
        for direction, want in (("top_down", top), ("bottom_up", bottom)):
            m = automaton.build(chain, direction)
            found, moves = automaton.run(m, labels, depths)
            assert found == {(0, 0)} and moves == want
            assert m.stats() == {"states": 5, "transitions": 4, "finals": 1}


def test_stack_states_of_the_example():
    labels, depths = tree("a(b(c(d)),b(c(d(e),e(f))))")
    m = automaton.build([(0, 0, pf.chains(pf.parse("//c//d//e"))[0]), (1, 0, pf.chains(pf.parse("//c//e//f"))[0])])
    trace = []
    found, _ = automaton.run(m, labels, depths, trace=trace)
    assert found == {(0, 0), (1, 0)}
    moved = {node: states for node, states in trace if states}
    assert set(moved) == {5, 6, 7, 8, 9} - {5} | {5}  # c, d, e, e, f of the second branch; none of the first
    assert not any(n in moved for n in (1, 2, 3))


OPTIONS = [
    {}, {"build": "insert"}, {"per_length": True}, {"method": "envelope_batch", "batch": 7}, {"method": "bottom_up"}, {"method": "top_down"}, {"method": "unshared"},
    {"method": "sequence_scan"}, {"method": "label_index"}, {"method": "label_index", "key": "leaf"}, {"encoding": "auto"}, {"block": 9}, {"dedup": True}, {"method": "bottom_up", "axes": "descendant_only"},
]


def test_all_methods_agree_on_random_trees(spark):
    rng = random.Random(12)
    docs = frame(spark, [random_tree(rng, rng.randint(1, 14)) for _ in range(60)])
    profs = spark.createDataFrame([(i, random_profile(rng)) for i in range(60)], "profile_id long, xpath string")
    want = set(map(tuple, filters.match(docs, profs, method="brute_force").collect()))
    assert len(want) > 100
    for o in OPTIONS:
        got = list(map(tuple, filters.match(docs, profs, **o).collect()))
        assert len(got) == len(set(got)) and set(got) == want, o
    ordered = set(map(tuple, filters.match(docs, profs, method="brute_force", semantics="ordered").collect()))
    assert set(map(tuple, filters.match(docs, profs, semantics="ordered", encoding="auto").collect())) == ordered


def test_values_and_variants(spark):
    docs = spark.createDataFrame(
        [(0, 0, ["a", "b"], [0, 1], [{}, {"k": "1", "text": "x"}]), (1, 0, ["a", "b"], [0, 1], [{"k": "1"}, {}]), (2, 0, ["a", "b", "b"], [0, 1, 1], [{}, {"k": "2"}, {"k": "10"}])], PACKED
    )
    ask = ["//a/b[@k=\"1\"]", "//b[@k>2]", "//a[@k]", "//b[text()='x']", "//a[b='x']", "//b[@k!=1]", "/a/b[@k=1 and @k=2]", "/b"]
    profs = spark.createDataFrame(list(enumerate(ask)), "profile_id long, xpath string")
    want = {(0, 0), (2, 1), (1, 2), (0, 3), (0, 4), (2, 5)}
    for o in [*OPTIONS, {"method": "bottom_up", "values": "state"}, {"method": "bottom_up", "values": "bloom"}, {"values": "leaf"}]:
        assert set(map(tuple, filters.match(docs, profs, **o).collect())) == want, o


def test_empty_sides(spark):
    none = spark.createDataFrame([], "profile_id long, xpath string")
    docs = frame(spark, [(["zz"], [0]), ([], [])])
    one = spark.createDataFrame([(1, "//q"), (2, "/zz")], "profile_id long, xpath string")
    for o in OPTIONS:
        assert filters.match(docs, none, **o).count() == 0
        assert set(map(tuple, filters.match(docs, one, **o).collect())) == {(0, 2)}
        assert filters.match(docs.limit(0), one, **o).count() == 0


def test_structural_bait_is_a_candidate_and_no_match(spark):
    docs = frame(spark, [tree("deal(head(pri),line)")])
    bait = spark.createDataFrame([(0, "//line//pri")], "profile_id long, xpath string")
    assert filters.match(docs, bait, exact=False).count() == 1 and filters.match(docs, bait).count() == 0


def test_machine_tables_count_shared_suffixes(spark):
    rows = pf.chain_rows([(0, "//a/b/c"), (1, "//x/b/c"), (2, "//a/b/d")])
    steps = spark.createDataFrame(rows, "profile_id long, chain_no int, step_no int, axis string, label string")
    for d in ("bottom_up", "top_down"):
        m = automaton.build([(p, 0, pf.chains(pf.parse(x))[0]) for p, x in ((0, "//a/b/c"), (1, "//x/b/c"), (2, "//a/b/d"))], d)
        assert automaton.tables(steps, d).count() == m.stats()["transitions"]


def test_xml_round_trip_and_strictness(spark):
    text = "<a k=\"1 &amp; 2\"><!-- no --><b>x &lt; y</b><c/><![CDATA[raw <]]></a>"
    labels, depths, attrs = xml.packed(text, "xml")
    assert (labels, depths) == (["a", "b", "c"], [0, 1, 1]) and attrs == [{"k": "1 & 2", "text": "raw <"}, {"text": "x < y"}, {}]
    docs = spark.createDataFrame([(1, 0, labels, depths, attrs)], PACKED)
    again = xml.shred(xml.serialise(docs)).first()
    assert (again.labels, again.depths, again.attrs) == (labels, depths, attrs)
    for bad in ("<a>", "<a></b>", "</a>", "<a><b></a></b>"):
        with pytest.raises(xml.NotWellFormed):
            xml.packed(bad, "xml")
    html = "<p>one<p>two<br><b>bold<script>var t='</p>'</script><ul><li>x<li>y</ul></section>"
    assert list(zip(*xml.packed(html, "html")[:2])) == [("p", 0), ("p", 0), ("br", 1), ("b", 1), ("script", 2), ("ul", 2), ("li", 3), ("li", 3)]
    assert xml.packed(None, "html") == ([], [], [])


def test_registry_versions(spark):
    m = manager.ProfileManager(spark)
    m.subscribe(1, "//a", "x")
    before = m.snapshot()
    m.modify(1, "//b", "y")
    m.subscribe(2, "//c", "z")
    m.unsubscribe(1)
    assert [r.profile_id for r in m.snapshot().collect()] == [2] and before.first().xpath == "//a"
    with pytest.raises(pf.ProfileError):
        m.subscribe(3, "//[", "x")


def test_workload_knobs(spark):
    for sel in (1, 25):
        docs = trees.order_trees(spark, SF, sel)
        n = docs.count()
        got = filters.match(docs, pf.workload(spark, docs, n, 200, sel))
        assert got.select("doc_id").distinct().count() == n * sel // 100
        assert got.select("profile_id").distinct().count() == 50


def test_default_plans_move_no_documents(spark):
    docs = catalog.docs_of(spark, SF)
    plan = filters.match(docs, catalog.profiles_of(spark, SF))._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "CartesianProduct" not in plan and "NestedLoop" not in plan


def test_scans_prune_and_push(spark):
    plan = catalog.QUERIES["match_documents_labels"](spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert "n_chars" not in plan
    plan = spark.read.parquet(f"{SF}/events.parquet").where("event_type = 'click'").select("event_id")._jdf.queryExecution().executedPlan().toString()
    assert "EqualTo(event_type,click)" in plan and "props" not in plan


def test_every_query_has_a_body_and_oracles_name_queries():
    assert set(catalog.ORACLES) <= set(catalog.QUERIES) and len(catalog.QUERIES) > 100


@pytest.mark.parametrize("name", ["match_relational", "candidates_envelope_native", "candidates_string_engine", "stream_match_events", "index_after_update"])
def test_native_routes(spark, name):
    got = catalog.QUERIES[name](spark, SF)
    if name == "index_after_update":
        rows = got.collect()
        assert len(rows) > 400 and all(r.n >= 1 for r in rows)  # each entry is found by itself at least
    elif name == "match_relational":
        plain = catalog.profiles_of(spark, SF).where("xpath NOT LIKE '%@%'")
        assert set(map(tuple, got.collect())) == set(map(tuple, filters.match(catalog.docs_of(spark, SF), plain).collect()))
    elif name.startswith("candidates"):
        want = filters.match(catalog.docs_of(spark, SF), catalog.profiles_of(spark, SF), exact=False)
        assert set(map(tuple, got.collect())) == set(map(tuple, want.collect()))
    else:
        from twigsieve.operators.trees import event_trees

        want = filters.match(event_trees(spark.read.parquet(f"{SF}/events.parquet")), catalog.event_profiles(spark))
        assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_brute_force_query_takes_all_profiles(spark):
    folder = "/root/testdata/sf0.001"
    got = sorted(map(tuple, catalog.QUERIES["match_brute_force"](spark, folder).collect()))
    assert got == sorted(map(tuple, catalog.QUERIES["match_env_sequential"](spark, folder).collect()))
    assert len({p % 8 for _, p in got}) > 1


def test_top_down_runs_look_each_place_up_once():
    """Sets of states that were met before are looked up, and transitions are those of the plain run."""
    rng = random.Random(5)
    docs = [random_tree(rng, rng.randint(1, 14)) for _ in range(80)]
    chains = [(i, no, c) for i in range(40) for no, c in enumerate(pf.chains(pf.parse(random_profile(rng))))]
    for share in (True, False):
        m = automaton.build(chains, "top_down", share)
        want = [automaton.run(m, *d, trace=[]) for d in docs]
        assert [automaton.run(m, *d) for d in docs] == want
        made = m._d.held
        assert [automaton.run(m, *d) for d in docs] == want and m._d.held == made
        m._d.HELD = 50  # starts anew between documents
        assert [automaton.run(m, *d) for d in docs] == want and m._d.held < made


def test_agreement_moves_no_pair(spark):
    """the same numbers as joins of the answers give, from one scan without a shuffle of pairs."""
    rng = random.Random(6)
    docs = frame(spark, [random_tree(rng, rng.randint(1, 14)) for _ in range(50)])
    profs = spark.createDataFrame([(i, random_profile(rng)) for i in range(40)], "profile_id long, xpath string")
    n = filters.match(docs, profs).count()
    for block in (100, 9):
        got = filters.agreement(docs, profs, catalog.METHODS, block)
        assert sorted(map(tuple, got.collect())) == sorted((m, n, 0) for m in catalog.METHODS)
    assert "Join" not in got._jdf.queryExecution().executedPlan().toString()
    assert sorted(map(tuple, filters.agreement(docs.limit(0), profs, catalog.METHODS).collect())) == sorted((m, 0, 0) for m in catalog.METHODS)


def test_transition_counts_need_no_verification(spark, monkeypatch):
    """F8: the transitions of exact matching, from candidates alone."""
    docs, p = catalog.docs_of(spark, SF), catalog.profiles_of(spark, SF)
    want = {m: filters.match(docs, p, measures=True, method=m).agg(F.sum("transitions")).first()[0] for m in ("bottom_up", "top_down", "unshared")}
    real, asked = filters.match, []
    monkeypatch.setattr(filters, "match", lambda *a, **o: (asked.append(o.get("exact", True)), real(*a, **o))[1])
    assert dict(map(tuple, catalog.transition_counts(spark, SF).collect())) == want and not any(asked)


def test_tally_matches_equal_texts_once(spark):
    """distinct documents, distinct profiles and matches, with equal texts under several numbers."""
    rng = random.Random(7)
    docs = frame(spark, [random_tree(rng, rng.randint(1, 14)) for _ in range(50)])
    texts = [random_profile(rng) for _ in range(20)]
    profs = spark.createDataFrame([(i, texts[i % 20]) for i in range(70)], "profile_id long, xpath string")
    want = filters.match(docs, profs).agg(F.count_distinct("doc_id"), F.count_distinct("profile_id"), F.count("*")).first()
    assert want[2] > 100
    for block in (1000, 7):
        assert tuple(filters.tally(docs, profs, block).first()) == tuple(want)
    assert tuple(filters.tally(docs.limit(0), profs).first()) == (0, 0, 0)


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_envelope_patterns_are_literals(spark):
    """no pattern is compiled for a row, none goes back, and documents meet no join of patterns."""
    got = catalog.QUERIES["candidates_envelope_patterns"](spark, SF)
    assert "NestedLoop" not in plan_of(got)
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, catalog.candidates_envelope(spark, SF).collect()))
    seqs = spark.createDataFrame([([2, 3], [2, 4], 2)], "lo array<int>, hi array<int>, min_len int")
    pattern = seqs.select(fm.envelope_pattern(F.col("lo"), F.col("hi"), F.col("min_len"))).first()[0]
    texts = spark.createDataFrame([([1, 2, 1, 4],), ([4, 2],), ([],), ([3, 2, 2, 3],)], "seq array<int>")
    assert [r[0] for r in texts.select(fm.as_string(F.col("seq")).rlike(pattern)).collect()] == [True, False, False, True] and pattern.count("*") == pattern.count("*+")


def test_patterns_of_many_profiles_in_parts(spark, monkeypatch):
    """distinct patterns as literals, in one scan or several; profiles of several chains and without any."""
    rng = random.Random(10)
    docs = frame(spark, [random_tree(rng, rng.randint(1, 14)) for _ in range(50)])
    profs = spark.createDataFrame([(i, random_profile(rng)) for i in range(60)] + [(60, "//*")], "profile_id long, xpath string")
    want = sorted(map(tuple, filters.match(docs, profs, exact=False).collect()))
    way = F.sort_array(F.collect_list(F.struct((-F.col("step_no")).alias("k"), "label")))
    seqs = pf.parsed(profs).groupBy("profile_id", "chain_no").agg(F.transform(F.filter(way, lambda x: x["label"] != "*"), lambda x: x["label"]).alias("seq"))
    sym = {r[0]: i for i, r in enumerate(seqs.select(F.explode("seq")).distinct().collect(), 1)}
    chains = encode.as_symbols(seqs, sym).select("profile_id", fm.sequence_pattern(F.col("seq")).alias("pattern"))
    for most in (2000, 7):
        monkeypatch.setattr(filters, "PATTERNS", most)
        got = filters.by_patterns(encode.numbered(docs, sym), chains)
        assert "NestedLoop" not in plan_of(got) and sorted(map(tuple, got.collect())) == want and len(want) > 100


def test_sql_sequences_meet_by_label(spark):
    """sequences meet the documents of a label, by an equal join; counts are those of the candidates."""
    got = catalog.sql_subsequence_udf(spark, SF)
    assert "NestedLoop" not in plan_of(got)
    alone = catalog.chain_seqs(spark, SF).groupBy("profile_id").agg(F.max("chain_no").alias("m")).where("m = 0")
    want = catalog.candidates_envelope(spark, SF).join(alone, "profile_id").groupBy("profile_id").agg(F.count("*"))
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_native_descent_tests_equal_sequences_once(spark):
    """entries of one sequence are tested once and then expanded."""
    got = catalog.candidates_envelope_native(spark, SF)
    assert "inline" in plan_of(got) and sorted(map(tuple, got.collect())) == sorted(map(tuple, catalog.candidates_envelope(spark, SF).collect()))
    rows = spark.createDataFrame([([1, 2], [1, 3, 2]), ([1, 4], [1, 3, 2]), ([], [1]), ([1], [])], "a array<int>, b array<int>")
    assert [r[0] for r in rows.select(fm.has_ends(F.col("a"), F.col("b"))).collect()] == [True, False, True, False]


def test_relational_shares_beginnings(spark):
    """profiles that begin alike are one state; no round joins rows of profiles."""
    rng = random.Random(4)
    docs = frame(spark, [random_tree(rng, rng.randint(1, 14)) for _ in range(50)])
    chains = ["".join(rng.choice(("/", "//")) + rng.choice("abcd") for _ in range(rng.randint(1, 5))) for _ in range(40)]
    profs = spark.createDataFrame([(i, chains[i % 40]) for i in range(90)], "profile_id long, xpath string")
    want = sorted(map(tuple, filters.match(docs, profs, method="brute_force").collect()))
    got = filters.relational(trees.explode_nodes(docs), pf.parsed(profs))
    assert sorted(map(tuple, got.collect())) == want and len(want) > 50
    assert "SortMergeJoin [profile_id" not in plan_of(got)
    assert filters.relational(trees.explode_nodes(docs), pf.parsed(profs.limit(0))).count() == 0


def test_transition_example_reads_messages(spark):
    """both directions on each of the given orders."""
    got = catalog.QUERIES["example_transitions"](spark, SF)
    assert any(f.endswith("orders.parquet") for f in got.inputFiles())
    m = {d: automaton.build([(0, 0, pf.chains(pf.parse("//items/line/part/brand_13"))[0])], d) for d in ("top_down", "bottom_up")}
    want = [(r.doc_id, d, automaton.run(m[d], list(r.labels), list(r.depths), trace=[])[1]) for r in catalog.docs_of(spark, SF).collect() for d in m]
    assert sorted(map(tuple, got.collect())) == sorted(want)


def test_stack_example_reads_messages(spark):
    """two profiles that begin alike, over the given orders."""
    got = catalog.QUERIES["example_stack"](spark, SF)
    assert any(f.endswith("orders.parquet") for f in got.inputFiles())
    docs = catalog.docs_of(spark, SF)
    two = spark.createDataFrame([(0, "//line//part//brand_13"), (1, "//line//brand_22//supplier")], "profile_id long, xpath string")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, filters.match(docs, two, method="brute_force").collect()))


def test_relational_query_takes_all_profiles(spark):
    """profiles with conditions are matched as well, by the same joins."""
    got = sorted(map(tuple, catalog.QUERIES["match_relational"](spark, SF).collect()))
    assert got == sorted(map(tuple, filters.match(catalog.docs_of(spark, SF), catalog.profiles_of(spark, SF)).collect()))
    valued = {r.profile_id for r in catalog.profiles_of(spark, SF).where("xpath LIKE '%@%'").collect()}
    assert any(p in valued for _, p in got)


def test_relational_looks_at_conditions(spark):
    """conditions of every kind, on any step, beside the same steps without any."""
    docs = spark.createDataFrame(
        [(0, 0, ["a", "b"], [0, 1], [{}, {"k": "1", "text": "x"}]), (1, 0, ["a", "b"], [0, 1], [{"k": "1"}, {}]), (2, 0, ["a", "b", "b", "c"], [0, 1, 1, 2], [{}, {"k": "2"}, {"k": "10"}, None])], PACKED
    )
    ask = ['//a/b[@k="1"]', "//b[@k>2]", "//a[@k]", "//b[text()='x']", "//a[b='x']", "//b[@k!=1]", "/a/b[@k=1 and @k=2]", "/b", "//a/b", "//b[@k=10]/c", "//b[@k=2]/c", "/a[@k=1]/b", "//a[b[@k=10]/c]/b[@k=2]", "//b[@k=1 ]//b"]
    profs = spark.createDataFrame(list(enumerate(ask)), "profile_id long, xpath string")
    want = sorted(map(tuple, filters.match(docs, profs, method="brute_force").collect()))
    got = filters.relational(trees.explode_nodes(docs), pf.parsed(profs, pf.tested_rows, pf.TESTED_STEP))
    assert sorted(map(tuple, got.collect())) == want and {p for _, p in want} == {0, 1, 2, 3, 4, 5, 8, 9, 11, 12}
    assert pf.chain_rows(list(enumerate(ask))) == [r[:5] for r in pf.tested_rows(list(enumerate(ask)))]


def batch_of(docs):
    return DocBatch(pa.array([x for x, _ in docs], pa.list_(pa.string())), pa.array([d for _, d in docs], pa.list_(pa.int32())))


@pytest.mark.parametrize("direction,share,axes", [("bottom_up", True, "exact"), ("bottom_up", True, "descendant_only"), ("top_down", True, "exact"), ("top_down", False, "exact")])
def test_automata_run_over_a_batch(direction, share, axes, monkeypatch):
    """a batch of documents at once finds what each document's own run finds, with as many transitions, whole or in halves."""
    rng = random.Random(31)
    docs = [random_tree(rng, rng.randint(1, 25)) for _ in range(90)]
    docs[0], docs[40], docs[89] = ([], []), (["zz"], [0]), ([], [])
    m = automaton.build([(i, no, c) for i in range(60) for no, c in enumerate(pf.chains(pf.parse(random_profile(rng))))], direction, share, axes)
    want = [automaton.run(m, *d, trace=[]) for d in docs]
    found = sorted((i, pid) for i, (chains, _) in enumerate(want) for pid, _ in chains)
    assert len(found) > 300
    b = batch_of(docs)
    for most in (automaton.Batch.PAIRS, 200, 1):
        monkeypatch.setattr(automaton.Batch, "PAIRS", most)
        machine = automaton.Batch(m)
        d, k, moves = machine.run(b.doc, b.depth, b.parent, b.symbols(machine.names.get, machine.names["*"]), b.n)
        assert sorted(zip(d.tolist(), k.tolist())) == found and moves.tolist() == [n for _, n in want]
    none = automaton.Batch(automaton.build([], direction))
    assert [x.tolist() for x in none.run(b.doc, b.depth, b.parent, b.symbols(none.names.get, none.names["*"]), b.n)] == [[], [], [0] * b.n]


def test_no_method_goes_through_documents_one_by_one(monkeypatch):
    """the automata and the scan take a batch together; methods side by side encode it once and answer as each alone."""
    rng = random.Random(32)
    docs = [random_tree(rng, rng.randint(1, 14)) for _ in range(50)]
    rows = [(i, random_profile(rng)) for i in range(40)]
    b, count = batch_of(docs), lambda: {x: np.zeros(len(docs), np.int64) for x in filters.COUNTERS}
    monkeypatch.setattr(index.Scan, "TESTS", 60)
    want = sorted((i, k) for i, d in enumerate(docs) for k, (_, x) in enumerate(rows) if verify.matches(pf.parse(x), verify.Tree(*d, None)))
    made = []
    real = DocBatch.sequences
    monkeypatch.setattr(automaton, "run", None)
    monkeypatch.setattr(index.FlatIndex, "step", None)
    monkeypatch.setattr(DocBatch, "sequences", lambda self, sym: (made.append(1), real(self, sym))[1])
    first = filters.Compiled(rows, filters.Options())
    for c in [first, *[filters.Compiled(rows, filters.Options(method=m), like=first) for m in catalog.METHODS]]:
        for batch in (b, batch_of(docs[:0]), b):
            n = count()
            d, k = c.candidates(batch, n)
            hit = c.verified(batch, d, k)
            assert sorted(zip(d[hit].tolist(), k[hit].tolist())) == (want if batch is b else [])
        alone = count()
        filters.Compiled(rows, c.o).candidates(b, alone)
        assert all((n[x] == alone[x]).all() for x in n)
    made.clear()
    for c in [first, *[filters.Compiled(rows, filters.Options(method=m), like=first) for m in catalog.METHODS]]:
        c.candidates(b, count())
    assert len(want) > 100 and len(made) <= 1
