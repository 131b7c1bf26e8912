"""Queries over the changing index, its levels and its parts, the worked examples, and the experiments."""

from __future__ import annotations

import json

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twigsieve.functions import match as fm
from twigsieve.operators import automaton, encode, envelope, filters, index, profiles as pf, trees
from twigsieve.plans import oracle
from twigsieve.plans.catalog import ALL, BARS, CHAINS, MATCHES, NODES, PROFILES, chain_steps, docs_of, matches_of, names, nodes_of, numbered_seqs, profiles_of, query
from twigsieve.runtime import on_disk, ship_package, table

# The dynamic index. Entries are dealt to SHARDS trees by profile; a tree is built, changed and searched in one task.

SHARDS = 4
ENTRY = "profile_id long, chain_no int, n long"


def by_shard(spark, sf_dir, run) -> DataFrame:
    """run(rows) -> (profile_id, chain_no, n) for the entries (profile_id, chain_no, seq) of each shard."""
    ship_package(spark)
    seqs, _ = numbered_seqs(spark, sf_dir)

    def task(pdf: pd.DataFrame) -> pd.DataFrame:
        rows = [(int(p), int(c), [int(x) for x in s]) for p, c, s in zip(pdf["profile_id"], pdf["chain_no"], pdf["seq"])]
        return pd.DataFrame(run(sorted(rows)), columns=["profile_id", "chain_no", "n"])

    dealt = seqs.select("profile_id", "chain_no", "seq", F.pmod(F.col("profile_id"), F.lit(SHARDS)).alias("shard"))
    return dealt.groupBy("shard").applyInPandas(task, ENTRY)


def _inside(a: str, b: str) -> str:
    """SQL: is the list a a subsequence of the list b?"""
    return f"('|' || array_to_string({b}, '||') || '|') LIKE ('%|' || array_to_string({a}, '|%|') || '|%')"


@query(CHAINS + f" SELECT e.profile_id, e.chain_no, count(*) AS n FROM chains e JOIN chains s ON s.profile_id % {SHARDS} = e.profile_id % {SHARDS} AND {_inside('s.seq', 'e.seq')} WHERE e.profile_id % 7 <> 0 AND s.profile_id % 7 <> 0 GROUP BY ALL")
def index_after_delete(spark, sf_dir):
    """Trees by insertion; every seventh profile is deleted (underfull nodes give their entries back); each entry left is
    searched for: how many entries are subsequences of it?"""

    def run(rows):
        t = index.EnvelopeTree(6, 2)
        for p, c, s in rows:
            t.insert(s, (p, c))
        for p, c, s in rows:
            if p % 7 == 0 and not t.delete(s, (p, c)):
                raise AssertionError("an entry is lost")
        return [(p, c, len(t.search(s)[0])) for p, c, s in rows if p % 7]

    return by_shard(spark, sf_dir, run)


CHANGED = CHAINS + ", changed AS (SELECT profile_id, chain_no, CASE WHEN profile_id % 5 = 0 THEN list_reverse(seq) ELSE seq END AS seq FROM chains)"


@query(CHANGED + f" SELECT e.profile_id, e.chain_no, count(*) AS n FROM changed e JOIN changed s ON s.profile_id % {SHARDS} = e.profile_id % {SHARDS} AND {_inside('s.seq', 'e.seq')} GROUP BY ALL")
def index_after_update(spark, sf_dir):
    """Every fifth profile's sequences are turned round in place; then each entry is searched for."""

    def run(rows):
        t = index.EnvelopeTree(6, 2)
        for p, c, s in rows:
            t.insert(s, (p, c))
        now = [(p, c, s[::-1] if p % 5 == 0 else s) for p, c, s in rows]
        for (p, c, s), (_, _, new) in zip(rows, now):
            if p % 5 == 0 and not t.update(s, new, (p, c)):
                raise AssertionError("an entry is lost")
        return [(p, c, len(t.search(s)[0])) for p, c, s in now]

    return by_shard(spark, sf_dir, run)


@query(
    CHAINS
    + f""", alive AS (SELECT *, CASE WHEN profile_id % 2 = 0 THEN -1 ELSE profile_id END AS born, CASE WHEN profile_id % 8 = 4 THEN profile_id + 40 ELSE 1000000000 END AS gone FROM chains)
    SELECT e.profile_id, e.chain_no, (SELECT count(*) FROM alive s WHERE s.profile_id % {SHARDS} = e.profile_id % {SHARDS} AND s.born <= e.profile_id AND s.gone > e.profile_id AND {_inside('s.seq', 'e.seq')}) AS n
    FROM alive e WHERE e.profile_id % 3 = 0"""
)
def index_intermixed_changes(spark, sf_dir):
    """Insertions, deletions and searches in turn: even profiles are there from the start; at its own number an odd one
    comes, one of every eight goes 40 numbers later, and every third is searched for among those there at the time."""

    def run(rows):
        t, by = index.EnvelopeTree(6, 2), {}
        for p, c, s in rows:
            by.setdefault(p, []).append((c, s))
            if p % 2 == 0:
                t.insert(s, (p, c))
        out = []
        for p in sorted(set(by) | {q + 40 for q in by if q % 8 == 4}):
            if p % 2:
                for c, s in by.get(p, ()):
                    t.insert(s, (p, c))
            if (p - 40) % 8 == 4:
                for c, s in by.get(p - 40, ()):
                    t.delete(s, (p - 40, c))
            if p % 3 == 0:
                out += [(p, c, len(t.search(s)[0])) for c, s in by.get(p, ())]
        return out

    return by_shard(spark, sf_dir, run)


@query(
    CHAINS
    + """, placed AS (SELECT *, row_number() OVER (ORDER BY seq, profile_id * 10 + chain_no) - 1 AS r FROM chains),
    leveled AS (SELECT l, (r // (16 ** (l + 1))::BIGINT)::BIGINT AS node_id, (r // (16 ** l)::BIGINT)::BIGINT AS child, seq FROM placed, range(3) t(l))
    SELECT l::INT AS level, node_id, count(DISTINCT child) AS n_children, min(len(seq))::INT AS min_len, max(len(seq))::INT AS max_len,
      min(seq[1]) AS lo1, max(seq[1]) AS hi1, coalesce(min(seq[2]), '') AS lo2, coalesce(max(seq[2]), '') AS hi2
    FROM leveled WHERE l = 0 OR (SELECT count(*) FROM placed) > (16 ** l)::BIGINT GROUP BY l, node_id"""
)
def envelope_nested_levels(spark, sf_dir):
    """Envelopes of sequences, of those envelopes, and so on to the root; each level from the one below."""
    seqs, sym = numbered_seqs(spark, sf_dir)
    nodes, name = index.bulk_tables(seqs)[0], names(sym)
    at = lambda c, i: F.coalesce(name(F.get(c, F.lit(i))), F.lit(""))
    return nodes.select(F.col("level").cast("int").alias("level"), "node_id", "n_children", "min_len", "max_len", at("lo", 0).alias("lo1"), at("hi", 0).alias("hi1"), at("lo", 1).alias("lo2"), at("hi", 1).alias("hi2"))


@query(LEAF_COUNT := CHAINS + " SELECT count(*)::BIGINT AS entries, ceil(count(*) / 16.0)::BIGINT AS leaves FROM chains")
def index_source_by_level(spark, sf_dir):
    """The index as a sink partitioned by level and a source that reads only the leaf level's files."""
    nodes, _, _ = index.bulk_tables(numbered_seqs(spark, sf_dir)[0])
    from twigsieve.runtime import scratch_path

    path = scratch_path(spark, "index-by-level")
    nodes.write.partitionBy("level").parquet(path)
    return spark.read.parquet(path).where("level = 0").agg(F.sum("n_children").alias("entries"), F.count("*").alias("leaves"))


@query(CHAINS + " SELECT (count(*) / ceil(count(*) / 16.0))::DOUBLE AS mean_fill, max(len(seq))::INT AS longest FROM chains")
def index_memory(spark, sf_dir):
    """Fill of the leaves and the longest envelope; bytes are 8 for each place of an envelope."""
    leaves = index.bulk_tables(numbered_seqs(spark, sf_dir)[0])[0].where("level = 0")
    return leaves.agg(F.avg("n_children").alias("mean_fill"), F.max("max_len").alias("longest"))


# Parts of the index


@query(ALL)
def match_partitioned_index(spark, sf_dir):
    """Profiles in parts of 100 entries; documents go only to parts whose envelope they pass; no scan for each part."""
    return filters.match_partitioned(docs_of(spark, sf_dir), profiles_of(spark, sf_dir), part=100)


@query(BARS + " SELECT doc_id, profile_id FROM candidates")
def candidates_partitioned_index(spark, sf_dir):
    return filters.match_partitioned(docs_of(spark, sf_dir), profiles_of(spark, sf_dir), part=64, exact=False)


@query(BARS + " SELECT doc_id, profile_id FROM candidates")
def candidates_envelope_patterns(spark, sf_dir):
    """Symbols as characters: the leaf envelopes as RLIKE patterns, then the entries below those that hit."""
    seqs, sym = numbered_seqs(spark, sf_dir)
    nodes, entries, _ = index.bulk_tables(seqs)
    leaves = nodes.where("level = 0").select("node_id", fm.envelope_pattern(F.col("lo"), F.col("hi"), F.col("min_len")).alias("pat"))
    chains = entries.select("profile_id", "node_id", fm.sequence_pattern(F.col("seq")).alias("pattern"))
    return filters.by_patterns(encode.numbered(docs_of(spark, sf_dir), sym), chains, leaves)


@query(CHAINS + ", e AS (SELECT len(seq) AS len, min(seq[1]) AS lo, max(seq[1]) AS hi FROM chains GROUP BY len(seq)) SELECT a.len::INT AS a, b.len::INT AS b, a.lo <= b.lo AND b.hi <= a.hi AS first_holds, a.lo <= b.hi AND b.lo <= a.hi AS first_meets FROM e a JOIN e b ON a.len < b.len")
def envelope_pairs(spark, sf_dir):
    """Containment and overlap of envelopes as Column predicates, on their first places."""
    e = envelope.of_groups(numbered_seqs(spark, sf_dir)[0].withColumn("len", F.size("seq")), "len")
    one = e.select("len", F.slice("lo", 1, 1).alias("lo"), F.slice("hi", 1, 1).alias("hi"))
    a, b = one.toDF("a", "alo", "ahi"), one.toDF("b", "blo", "bhi")
    return a.join(b, F.col("a") < F.col("b")).select("a", "b", fm.envelope_contains(F.col("alo"), F.col("ahi"), F.col("blo"), F.col("bhi")).alias("first_holds"), fm.envelopes_meet(F.col("alo"), F.col("ahi"), F.lit(1), F.col("blo"), F.col("bhi")).alias("first_meets"))


# Sequences back and forth


@query(NODES + oracle.RANKED + ", ups AS (SELECT doc_id, list(parent_pre ORDER BY key || '~') AS u FROM linked WHERE depth > 0 GROUP BY doc_id) SELECT doc_id, array_to_string(u[:-2], ' ') AS code FROM ups")
def prufer_classic_orders(spark, sf_dir):
    """The classic code, two shorter than the tree."""
    return encode.prufer_classic(docs_of(spark, sf_dir)).select("doc_id", F.array_join(F.transform("seq", lambda x: x.cast("string")), " ").alias("code"))


@query(NODES + oracle.RANKED + " SELECT doc_id, count(*) AS n, sum(pre * coalesce(parent_pre, -1))::BIGINT AS parents, sum(pre * length(label))::BIGINT AS labels FROM linked GROUP BY doc_id")
def decode_orders(spark, sf_dir):
    """Trees decoded from their numbered and labelled sequences alone, as sums over nodes, parents and labels."""
    ship_package(spark)
    docs = docs_of(spark, sf_dir)
    both = encode.nps(docs).withColumnRenamed("seq", "numbers").join(encode.lps(docs).withColumnRenamed("seq", "labels"), "doc_id")

    def run(batches):
        for pdf in batches:
            out = []
            for doc_id, numbers, labels in zip(pdf["doc_id"], pdf["numbers"], pdf["labels"]):
                t = encode.decode(list(numbers), list(labels))
                out.append((doc_id, len(t), sum(n * (-1 if u is None else u) for n, u, _ in t), sum(n * len(x) for n, _, x in t)))
            yield pd.DataFrame(out, columns=["doc_id", "n", "parents", "labels"])

    return both.mapInPandas(run, "doc_id long, n long, parents long, labels long")


@query(NODES + " SELECT label, (row_number() OVER (ORDER BY f, label))::INT AS sym FROM (SELECT label, min(doc_id) AS f FROM nodes GROUP BY label)")
def symbol_order_first_seen(spark, sf_dir):
    return encode.symbols(encode.label_counts(docs_of(spark, sf_dir)), "first_seen")


LENGTHS = NODES + oracle.RANKED + ", lengths AS (SELECT doc_id, any_value(family)::INT AS family, (count(*) - 1 + count(*) FILTER (leaf))::INT AS n FROM linked GROUP BY doc_id)"


@query(LENGTHS + " SELECT n, count(*) AS docs FROM lengths GROUP BY n")
def sequence_length_distribution(spark, sf_dir):
    return encode.lps(docs_of(spark, sf_dir)).groupBy(F.size("seq").alias("n")).agg(F.count("*").alias("docs"))


@query(LENGTHS + " SELECT family, quantile_cont(n, 0.5)::DOUBLE AS p50, quantile_cont(n, 0.9)::DOUBLE AS p90, max(n)::INT AS longest FROM lengths GROUP BY family")
def sequence_length_percentiles(spark, sf_dir):
    x = encode.lps(docs_of(spark, sf_dir)).select("doc_id", F.size("seq").alias("n")).join(docs_of(spark, sf_dir).select("doc_id", "family"), "doc_id")
    return x.groupBy("family").agg(F.percentile("n", F.lit(0.5)).alias("p50"), F.percentile("n", F.lit(0.9)).alias("p90"), F.max("n").alias("longest"))


# Automata


def _steps_sql() -> str:
    """Chains of (axis, label) steps, top down, as lists of strings."""
    bare = r"regexp_replace(xpath, '\[[^\]]*\]', '', 'g')"
    return f"""{PROFILES}, ways AS (
      SELECT profile_id, regexp_extract_all({bare}, '//?[^/]+') AS w FROM profiles UNION ALL SELECT profile_id, ['//deal', '/head', '/' || want_pri] FROM profiles WHERE want_pri IS NOT NULL
    ), turned AS (
      SELECT profile_id, w, list_transform(range(len(w), 0, -1), lambda i: CASE WHEN i = len(w) THEN '//' ELSE regexp_extract(w[i + 1], '^//?') END || regexp_replace(w[i], '^//?', '')) AS up FROM ways
    )"""


@query(
    _steps_sql()
    + """, prefixes AS (SELECT 'top_down' AS direction, array_to_string(w[:k], ' ') AS p, k = len(w) AS final FROM ways, LATERAL (SELECT unnest(range(1, len(w) + 1)) AS k)
      UNION ALL SELECT 'bottom_up', array_to_string(up[:k], ' '), k = len(up) FROM turned, LATERAL (SELECT unnest(range(1, len(up) + 1)) AS k))
    SELECT direction, count(DISTINCT p) AS transitions, count(DISTINCT p) AS states, count(DISTINCT p) FILTER (final)::BIGINT AS finals FROM prefixes GROUP BY direction"""
)
def automaton_sizes(spark, sf_dir):
    """Distinct prefixes of chains (top down) and of reversed chains (bottom up), built set-wise."""
    steps = chain_steps(spark, sf_dir)
    size = lambda d: automaton.tables(steps, d).agg(F.lit(d).alias("direction"), F.count("*").alias("transitions"), F.count_distinct("dst").alias("states"), F.sum((F.col("finals") > 0).cast("long")).alias("finals"))
    return size("bottom_up").unionByName(size("top_down"))


@query(MATCHES.replace("WHERE want_pri IS NULL OR want_pri = d.pri", "WHERE want_pri IS NULL OR (want_pri = d.pri AND n.vpath NOT LIKE '%/deal/head%')") + " SELECT doc_id, profile_id FROM matches")
def match_ordered_semantics(spark, sf_dir):
    """Ordered embedding: a branch's match comes after, and apart from, the one of the branch before it."""
    return filters.match(docs_of(spark, sf_dir), profiles_of(spark, sf_dir), semantics="ordered", encoding="auto")


@query(ALL)
def match_native_verification(spark, sf_dir):
    """Candidates joined with their documents' nodes and verified by node intervals, without Python."""
    candidates = filters.match(docs_of(spark, sf_dir), profiles_of(spark, sf_dir), exact=False)
    from twigsieve.plans.catalog import profile_tree

    return filters.verify_native(candidates, trees.explode_nodes(docs_of(spark, sf_dir)), profile_tree(spark, sf_dir))


@query(PROFILES + oracle.matches("xpath NOT LIKE '%@%' AND want_pri IS NULL") + " SELECT doc_id, profile_id FROM matches")
def match_relational_automaton(spark, sf_dir):
    """The shared bottom-up automaton as a transition table, run by joins from the nodes up."""
    plain = profiles_of(spark, sf_dir).where("xpath NOT LIKE '%@%' AND xpath NOT LIKE '%[head%'").select("profile_id")
    return filters.relational_automaton(nodes_of(spark, sf_dir), chain_steps(spark, sf_dir).join(plain, "profile_id"))


# Worked examples, on the messages; the small documents of the text are in tests/test_methods.py


def _ends(path: str) -> str:
    """SQL: does a node's path end like this?"""
    return f"regexp_matches(regexp_replace(vpath, '#[^/]*', '', 'g'), '{path}$')"


@query(
    NODES
    + f""", way AS (SELECT doc_id, key, label, {_ends('/items')} AS a, {_ends('/items/line')} AS b, {_ends('/items/line/part')} AS c, {_ends('/items/line/part/brand_13')} AS d FROM nodes),
    low AS (SELECT doc_id, key FROM way WHERE label = 'brand_13'),
    third AS (SELECT doc_id, key FROM way WHERE label = 'part' AND (doc_id, key) IN (SELECT (doc_id, left(key, length(key) - 5)) FROM low)),
    second AS (SELECT doc_id, key FROM way WHERE label = 'line' AND (doc_id, key) IN (SELECT (doc_id, left(key, length(key) - 5)) FROM third)),
    top AS (SELECT doc_id, key FROM way WHERE label = 'items' AND (doc_id, key) IN (SELECT (doc_id, left(key, length(key) - 5)) FROM second)),
    up AS (SELECT doc_id, count(*) AS n FROM (SELECT * FROM low UNION ALL SELECT * FROM third UNION ALL SELECT * FROM second UNION ALL SELECT * FROM top) GROUP BY doc_id),
    down AS (SELECT doc_id, sum(a::INT + b::INT + c::INT + d::INT) AS n FROM way GROUP BY doc_id)
    SELECT doc_id, 'top_down' AS direction, n::BIGINT AS transitions FROM down UNION ALL SELECT doc_id, 'bottom_up', coalesce(up.n, 0)::BIGINT FROM down LEFT JOIN up USING (doc_id)"""
)
def example_transitions(spark, sf_dir):
    """Transitions of one chain on each message, from the root down and from the leaves up."""
    chain = spark.createDataFrame([(0, "//items/line/part/brand_13")], "profile_id long, xpath string")
    docs = trees.order_trees(spark, sf_dir)
    of = lambda m: filters.match(docs, chain, measures=True, exact=False, method=m).select("doc_id", F.lit(m).alias("direction"), "transitions")
    return _union(of(m) for m in ("top_down", "bottom_up"))


@query(NODES + " SELECT DISTINCT doc_id, k::BIGINT AS profile_id FROM nodes JOIN (SELECT unnest([0, 1]) AS k, unnest(['(/[^/]*)*/line(#[^/]*)?/(.*/)?part/(.*/)?brand_13', '(/[^/]*)*/line(#[^/]*)?/(.*/)?brand_22/(.*/)?supplier']) AS p) ON regexp_full_match(vpath, p)")
def example_stack(spark, sf_dir):
    """The stack example's two profiles, alike in their first step and apart below it, on each message."""
    two = spark.createDataFrame([(0, "//line//part//brand_13"), (1, "//line//brand_22//supplier")], "profile_id long, xpath string")
    return filters.match(trees.order_trees(spark, sf_dir), two, method="bottom_up")


# Experiments: counts here, times in bench.py


def _row(df: DataFrame, **named) -> DataFrame:
    cols = [F.lit(v).alias(k) for k, v in named.items()]
    return df.agg(*cols, F.count_distinct("doc_id").alias("docs"), F.count_distinct("profile_id").alias("profiles"), F.count("*").alias("n"))


def _union(rows) -> DataFrame:
    out = None
    for r in rows:
        out = r if out is None else out.unionByName(r)
    return out


Q = 1000
EXP = oracle.nodes() + oracle.profiles(Q) + oracle.matches()


@query(EXP + ", sizes AS (SELECT count(*) // d AS n_docs FROM orders, (SELECT unnest([100, 10, 1]) AS d) GROUP BY d) SELECT n_docs, count(DISTINCT doc_id) AS docs, count(DISTINCT profile_id) AS profiles, count(*) AS n FROM sizes JOIN matches ON doc_id < n_docs GROUP BY n_docs")
def exp_vary_documents(spark, sf_dir):
    """The number of documents is what the experiment varies: a hundredth, a tenth and all of them."""
    n = table(spark, sf_dir, "orders").count()
    return _union(_row(filters.match(docs_of(spark, sf_dir).where(F.col("doc_id") < n // d), profiles_of(spark, sf_dir, Q)), n_docs=n // d) for d in (100, 10, 1)).withColumn("n_docs", F.col("n_docs").cast("long"))


def _count_sql(q: int) -> str:
    return f"(SELECT {q} AS q, count(DISTINCT doc_id) AS docs, count(DISTINCT profile_id) AS profiles, count(*) AS n FROM ({oracle.nodes()}{oracle.profiles(q)}{oracle.matches()} SELECT * FROM matches))"


@query(" UNION ALL ".join(map(_count_sql, (100, 1000))))
def exp_vary_profiles(spark, sf_dir):
    """E2 at 100 and 1,000 profiles."""
    return _union(_row(filters.match(docs_of(spark, sf_dir), profiles_of(spark, sf_dir, q)), q=q) for q in (100, 1000))


@query(_count_sql(10_000)[1:-1])
def exp_ten_thousand_profiles(spark, sf_dir):
    """E2 at 10,000 profiles."""
    return _row(filters.match(docs_of(spark, sf_dir), profiles_of(spark, sf_dir, 10_000)), q=10_000)


@query()
def exp_many_profiles(spark, sf_dir):
    """E2 at 100,000 profiles: a scan for each 20,000 distinct texts, and only numbers move."""
    return filters.tally(docs_of(spark, sf_dir), profiles_of(spark, sf_dir, 100_000)).select(F.lit(100_000).alias("q"), "docs", "profiles", "n")


def _sel_sql(s: int) -> str:
    return f"(SELECT {s} AS doc_sel, count(DISTINCT doc_id) AS docs, count(DISTINCT profile_id) AS profiles, count(*) AS n FROM ({oracle.nodes(s)}{oracle.profiles(Q, s)}{oracle.matches()} SELECT * FROM matches))"


def _selectivities(spark, sf_dir, shares) -> DataFrame:
    return _union(_row(filters.match(docs_of(spark, sf_dir, s), profiles_of(spark, sf_dir, Q, s)), doc_sel=s) for s in shares)


@query(" UNION ALL ".join(map(_sel_sql, (1, 25, 75))))
def exp_vary_selectivity(spark, sf_dir):
    """The share of documents that match."""
    return _selectivities(spark, sf_dir, (1, 25, 75))


@query(" UNION ALL ".join(map(_sel_sql, (10, 50, 100))))
def exp_vary_selectivity_further(spark, sf_dir):
    """E3 at the shares between."""
    return _selectivities(spark, sf_dir, (10, 50, 100))


@query(
    BARS + oracle.matches()
    + """ SELECT 'documents' AS stage, (SELECT count(*) FROM nodes) AS items UNION ALL SELECT 'document sequences', (SELECT sum(n)::BIGINT FROM seqs)
    UNION ALL SELECT 'profile sequences', (SELECT count(*) + count(want_pri) FROM profiles) UNION ALL SELECT 'index leaves', (SELECT ceil((count(*) + count(want_pri)) / 16.0)::BIGINT FROM profiles)
    UNION ALL SELECT 'candidates', (SELECT count(*) FROM candidates) UNION ALL SELECT 'matches', (SELECT count(*) FROM matches)"""
)
def exp_stage_breakdown(spark, sf_dir):
    """What each stage of the sequential method makes: nodes, symbols, sequences, leaves, candidates, matches."""
    docs, seqs = docs_of(spark, sf_dir), numbered_seqs(spark, sf_dir)[0]
    one = lambda df, name, c: df.agg(F.lit(name).alias("stage"), c.cast("long").alias("items"))
    got = filters.match(docs, profiles_of(spark, sf_dir), measures=True)
    return _union(
        [
            one(docs, "documents", F.sum(F.size("labels"))), one(encode.lps(docs), "document sequences", F.sum(F.size("seq"))), one(seqs, "profile sequences", F.count("*")),
            one(index.bulk_tables(seqs)[0].where("level = 0"), "index leaves", F.count("*")), one(got, "candidates", F.sum("candidates")), one(got, "matches", F.sum("matches")),
        ]
    )


@query(" UNION ALL ".join(f"(SELECT {q} AS q, m AS method, count(DISTINCT doc_id) AS docs, count(DISTINCT profile_id) AS profiles, count(*) AS n FROM ({oracle.nodes(25)}{oracle.profiles(q, 25)}{oracle.matches()} SELECT * FROM matches), (SELECT unnest(['envelope_sequential', 'envelope_batch']) AS m) GROUP BY m)" for q in (100, 400)))
def exp_batch_vs_sequential(spark, sf_dir):
    """E5: both envelope methods by the number of profiles, a quarter of the documents matching."""
    return _union(_row(filters.match(docs_of(spark, sf_dir, 25), profiles_of(spark, sf_dir, q, 25), method=m), q=q, method=m) for q in (100, 400) for m in ("envelope_sequential", "envelope_batch"))


@query(BARS + oracle.matches() + " SELECT variant, (SELECT count(*) FROM candidates) AS candidates, (SELECT count(*) FROM matches) AS matches FROM (SELECT unnest(['bulk', 'bulk_per_length', 'insert_overlap', 'insert_linear', 'insert_random']) AS variant)")
def exp_ablation_split(spark, sf_dir):
    """The way the index is built and split changes its shape, and no candidate."""
    variants = {"bulk": {}, "bulk_per_length": {"per_length": True}} | {f"insert_{s}": {"build": "insert", "split": s} for s in ("overlap", "linear", "random")}
    return _union(filters.match(docs_of(spark, sf_dir), profiles_of(spark, sf_dir), measures=True, **o).agg(F.lit(v).alias("variant"), F.sum("candidates").alias("candidates"), F.sum("matches").alias("matches")) for v, o in variants.items())


@query(MATCHES + " SELECT b AS batch, (SELECT count(*) FROM matches) AS matches FROM (SELECT unnest([100, 1000, 10000]) AS b)")
def exp_batch_size(spark, sf_dir):
    """The batch method by batch size; comparisons are in break_even_batch."""
    return _union(filters.match(docs_of(spark, sf_dir), profiles_of(spark, sf_dir), measures=True, method="envelope_batch", batch=b).agg(F.lit(b).alias("batch"), F.sum("matches").alias("matches")) for b in (100, 1000, 10_000))


@query()
def break_even_batch(spark, sf_dir):
    """Envelope comparisons of the batch method by batch size against the sequential method's, and which is less."""
    docs, p = docs_of(spark, sf_dir), profiles_of(spark, sf_dir)
    cost = lambda **o: filters.match(docs, p, measures=True, exact=False, **o).agg(F.sum(F.col("visits") + F.col("leaf_tests")).alias("comparisons"))
    alone = cost().withColumnRenamed("comparisons", "sequential")
    return _union(cost(method="envelope_batch", batch=b).withColumn("batch", F.lit(b)) for b in (10, 100, 1000)).crossJoin(alone).withColumn("gains", F.col("comparisons") < F.col("sequential"))  # one row each


@query(MATCHES + " SELECT 'envelope_sequential' AS method, count(*) AS n, round(count(*) / ((SELECT count(*) FROM docs) * (SELECT count(*) FROM profiles))::DOUBLE, 9) AS share FROM matches")
def relative_matches(spark, sf_dir):
    """Matches as a share of all pairs, the ground that a relative gain stands on."""
    pairs = docs_of(spark, sf_dir).count() * profiles_of(spark, sf_dir).count()
    return matches_of(spark, sf_dir).agg(F.lit("envelope_sequential").alias("method"), F.count("*").alias("n"), F.round(F.count("*") / F.lit(float(pairs)), 9).alias("share"))
