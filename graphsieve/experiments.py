"""Registered queries of the experiments, worked examples and further measures; ``queries`` adds them to its own."""

from __future__ import annotations

from pyspark.sql import functions as F

from graphsieve.functions.kernel import Host, Trie, contains, mappings, search_trie
from graphsieve.functions.sequence import Rarity
from graphsieve.model import Graphs, GraphSpec
from graphsieve.operators import catalogue as cat
from graphsieve.operators import cover as covers
from graphsieve.operators import prune
from graphsieve.plans import experiments as ex
from graphsieve.plans import index as ix
from graphsieve.plans import search
from graphsieve.plans import workloads as w
from graphsieve.sources import builders
from graphsieve.streaming import streams

# ---- worked examples: an order, two guests that share their first four entries, and a witness; labels are kinds of vertices ----
PREFIX = (("O", -1, 0, ()), ("P", 0, 0, ()), ("S", 0, 0, ((1, 0),)))
FIRST, SECOND = (*PREFIX, ("P", 0, 0, ()), ("S", 3, 0, ())), (*PREFIX, ("P", 0, 0, ()), ("O", 3, 0, ()))

HOST_SQL = """e as (select distinct l_orderkey g, l_partkey p, l_suppkey s from lineitem join orders on o_orderkey = l_orderkey join part on p_partkey = l_partkey join supplier on s_suppkey = l_suppkey),
 h as (select p, s from e where g = (select min(g) from (select g from e group by g having count(distinct p) > 1 and count(distinct s) > 1))),
 four as (select h.p, h.s, d.p p2 from h join (select distinct p from h) d on d.p <> h.p), five as (select four.*, z.s s2 from four join h z on z.p = four.p2 and z.s <> four.s)"""


def backtracking(spark, d):
    """All mappings of the shared prefix, of its first four entries, and of both guests, in the first order with two parts and
    two suppliers."""
    lines = builders.order_lines(spark, d).where("part is not null and supp is not null").select("graph_id", "part", "supp")
    wide = lines.groupBy("graph_id").agg(F.count_distinct("part").alias("p"), F.count_distinct("supp").alias("s")).where("p > 1 and s > 1").agg(F.min("graph_id").alias("graph_id"))
    own = sorted({(r["part"], r["supp"]) for r in lines.join(F.broadcast(wide), "graph_id").collect()})  # the lines of one order
    names = ["o", *(f"p{p}" for p in sorted({p for p, _ in own})), *(f"s{s}" for s in sorted({s for _, s in own}))]
    at, nbrs = {n: i for i, n in enumerate(names)}, [[] for _ in names]
    for a, b in {("o", n) for n in names[1:]} | {(f"p{p}", f"s{s}") for p, s in own}:
        nbrs[at[a]].append((at[b], 0))
        nbrs[at[b]].append((at[a], 0))
    host, rows = Host([n[0].upper() for n in names], nbrs), []
    for name, seq in (("prefix", PREFIX), ("shared entry", FIRST[:4]), ("first", FIRST), ("second", SECOND)):
        rows += [(name, ",".join(names[v] for v in m)) for m in mappings(seq, host)]
    trie, found = Trie(), set()
    trie.add(FIRST, 1)
    trie.add(SECOND, 2)
    search_trie(trie, host, (), {1, 2}, found)
    rows += [("answer", str(g)) for g in sorted(found)]
    return spark.createDataFrame(rows, "part string, mapping string")


BACKTRACKING = f"""with {HOST_SQL} select 'prefix' part, 'o,p' || p || ',s' || s mapping from h union all select 'shared entry', 'o,p' || p || ',s' || s || ',p' || p2 from four
 union all select 'first', 'o,p' || p || ',s' || s || ',p' || p2 || ',s' || s2 from five union all select distinct 'answer', '1' from five"""


def witness(spark, d):
    """Orders by their answers and candidates, with witness lists and without.  Suppliers of Europe have a label of their own; the
    second guest holds them and a line of another region, so an order without Europe rules it out before it is searched."""
    seen = (*PREFIX, ("E", 0, 0, ()))
    index = ix.LocalIndex(
        {1: {1: (3, FIRST), 2: (3, seen)}, 2: {3: (2, (("O", -1, 0, ()), ("E", 0, 0, ()), ("P", 0, 0, ((1, 0),))))}},
        {1: {1, 2}, 2: {2, 3}}, Rarity(), {1: "O,P,S|0-1,0-2,1-2", 2: "E,O|0-1"}, {},
    )
    kind = F.transform("labels", lambda x: F.when(x == "S:EUROPE", "E").otherwise(F.substring(x, 1, 1)))
    hosts, out = w.packed_hosts(spark, d).select("graph_id", kind.alias("labels"), "nbrs"), None
    for use in (True, False):
        run = search.run_made(search.two_phase(index, use), hosts).select(F.lit(use).alias("witness"), F.array_join("answers", ",").alias("answers"), "candidates")
        row = run.groupBy("witness", "answers", "candidates").agg(F.count("*").alias("hosts"))
        out = row if out is None else out.unionByName(row)
    return out


def witness_sql(lines: str) -> str:
    return f"""with {lines}, other as (select distinct g, p, s from line where r <> 'EUROPE'), one as (select distinct g from other), two as (select distinct a.g from other a join other b on a.g = b.g and a.p <> b.p and a.s <> b.s),
 europe as (select distinct g from line where r = 'EUROPE'),
 x as (select (o_orderkey in (select g from one))::int s, (o_orderkey in (select g from two))::int t, (o_orderkey in (select g from europe))::int e from orders)
 select use as witness, concat_ws(',', case when t = 1 then '1' end, case when s = 1 and e = 1 then '2' end, case when e = 1 then '3' end) answers, (s * (case when use and e = 0 then 1 else 2 end) + e)::bigint candidates, count(*) hosts
 from x, (values (true), (false)) y(use) group by 1, 2, 3"""


def optimum_small(spark, d):
    """Gain of the greedy rule and the best gain of any disjoint cover of a region's nations; the ratio is never below a half."""
    greedy, _, sets = ex.segment_covers(spark, d, gains=True)
    both = ex.segment_optima(sets).join(greedy, "region")
    return both.select("region", F.col("gain").cast("long").alias("greedy"), F.col("optimum").cast("long").alias("optimum"), (F.col("gain") >= F.col("optimum") / 2).alias("at_least_half"))


OPTIMUM = f"{ex.PICKS}, {ex.BEST} select b.region, greedy, optimum::bigint optimum, greedy >= optimum / 2 at_least_half from best b join (select region, sum(c * (len(own) - 1))::bigint greedy from picked where rule = 'average' group by 1) p using (region)"


def largest_first_orders(spark, d):
    i = w.shape_index(spark, d)
    costs = covers.cost(i.features)
    return covers.gain(covers.largest_first(i.occurrences, costs), costs).select("feature_id", "members", "gain")


def cost_models(spark, d):
    """Groups, gain and search steps of covers by the three costs: vertices, edges, and steps measured on the hosts."""
    from graphsieve.plans import measures

    guests, h, out = w.shapes(spark, d), w.packed_hosts(spark, d), None
    f, o = w.kept(spark, d, "features2", lambda: w.features_of(guests))
    f = w.cut(ex.with_mean_steps(f, h, ix.rarity(guests)))
    for model in ("vertices", "edges", "measured"):
        i = ix.build(guests, f, o, model)
        total = covers.gain(i.cover, covers.cost(f, model)).agg(F.sum("gain").alias("gain"), F.count("*").alias("groups"))
        row = measures.totals(search.run(i, h, "two_phase", summed=True)).select("answers", "steps").join(total, how="cross").withColumn("model", F.lit(model))  # one row each
        out = row if out is None else out.unionByName(row)
    return out


# ---- what the phases leave ----
def prefix_survivors(spark, d):
    """Features of the cover that each host holds, and those that it lacks."""
    i = w.shape_index(spark, d)
    local = i.local()
    prefixes = {f: local.prefix(f) for f in local.groups if f >= 0}

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            ids, held = [], []
            for g, labels, nbrs in zip(*(batch.column(c).to_pylist() for c in range(3))):
                host = Host(labels, nbrs)
                ids.append(g)
                held.append(sum(contains(p, host) for p in prefixes.values()))
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(held, pa.int64()), pa.array([len(prefixes) - h for h in held], pa.int64())], names=["query_id", "reached", "missed"])

    return w.packed_hosts(spark, d).select("graph_id", "labels", "nbrs").mapInArrow(run, "query_id long, reached long, missed long")


def excluded_pairs(spark, d):
    """Guests of reached groups that a missed feature's witness list rules out, by host."""
    i, h = w.shape_index(spark, d), w.packed_hosts(spark, d)
    with_, without = search.run(i, h, "two_phase"), search.run(i, h, "two_phase_no_witness")
    return without.select("query_id", F.col("candidates").alias("all")).join(with_.select("query_id", "candidates"), "query_id").select("query_id", (F.col("all") - F.col("candidates")).alias("excluded"))


def retest_count(spark, d):
    """How often the filter baselines search a feature again: once for each candidate that holds it, and the first time."""
    i, h, out = w.shape_index(spark, d), w.packed_hosts(spark, d), None
    for m in ("exclusion_filter", "split_forest"):
        row = search.run(i, h, m).agg(F.sum("retests").alias("again"), F.count("*").alias("hosts")).select(F.lit(m).alias("method"), "hosts", "again", (F.col("again") + F.col("hosts") * len(i.mined)).alias("tests"))
        out = row if out is None else out.unionByName(row)
    return out


def suffix_nodes(spark, d):
    """Nodes of the layered trie with and without levels and shared suffixes."""
    local = w.shape_index(spark, d).local()
    hosts, rows = ix.guest_hosts(local), []
    for levels in (True, False):
        for suffixes in (True, False):
            trie, depth = ix.layered_trie(local, hosts, levels, suffixes)
            rows.append((levels, suffixes, sum(1 for _ in trie.walk()), depth))
    return spark.createDataFrame(rows, "multi_level boolean, shared_suffixes boolean, nodes long, levels int")


def trie_paths(spark, d):
    """Every guest of a group trie by the path from the root to its node."""
    i = w.shape_index(spark, d)
    return ix.trie_paths(ix.trie_nodes(i.sequences)).where("ends > 0").groupBy("path").agg(F.sum("ends").alias("guests"))


def label_histogram(spark, d):
    """Vertices of each order graph by label, as a map in one row and counted again from it."""
    h = cat.label_histogram(w.hosts(spark, d).vertices)
    return h.select("graph_id", F.explode("histogram").alias("label", "n"))


# ---- directed graphs ----
def directed_sessions(spark, d):
    """Directed patterns of one and two edges, searched in weekly sessions whose edges go forward in time; answers of one edge
    by the labels of its two ends, for three methods that must agree."""
    spec = GraphSpec(directed=True)
    family = w.kept(spark, d, "graphs-directed-session", lambda: w.fixed(builders.session_graph(spark, d, spec=spec)))
    index, packed = w.family_index(spark, d, "directed-session", family, lo=0.0, hi=1.0, max_edges=2)
    v = w.cut(w.pattern_vertices(index))
    out = None
    for m in ("layered", "two_phase", "split_forest"):
        got = search.search(index, packed, m, "fused").join(v, "graph_id").groupBy("source", "target").agg(F.count("*").alias("hosts")).withColumn("method", F.lit(m))
        out = got if out is None else out.unionByName(got)
    return out


DIRECTED = """with s as (select event_id, ts, event_type t, user_id * 100000 + cast(floor(epoch(ts) / 604800) as bigint) g from events),
 l as (select *, lag(t) over (partition by g order by ts, event_id) p from s),
 ed as (select distinct g, p a, t b from l where p is not null union select g, t, t from s group by g, t having count(*) > 1)
 select 'E:' || a as "source", 'E:' || b as target, count(distinct g) hosts, m as "method" from ed, (values ('layered'), ('two_phase'), ('split_forest')) x(m) group by a, b, m"""


# ---- experiments ----
def _database(spark, d) -> Graphs:
    return ex.mined_pool(spark, d, "orders", w.hosts(spark, d))[0]


def _pool_index(spark, d) -> ix.Index:
    return w.kept(spark, d, "pool-index", lambda: ix.build(g := _database(spark, d), *w.features_of(g)))


def pool_contain(spark, d):
    """The default database: patterns that 0.5 to 10 % of the order graphs hold, searched in all order graphs."""
    return search.search(_pool_index(spark, d), w.packed_hosts(spark, d), "layered", "fused").groupBy("query_id").agg(F.count("*").alias("answers"))


def pool_buckets(spark, d):
    """Response, candidates and steps of every method by answer-size bucket of width 20 on the default database."""
    from graphsieve.plans import measures

    local, h, out = _pool_index(spark, d).local(), w.packed_hosts(spark, d), None
    for m in ("layered", "two_phase", "two_phase_no_witness", "split_forest"):
        row = measures.by_bucket(search.run_fused(local, h, search.MAKERS[m]), 20).withColumn("method", F.lit(m))
        out = row if out is None else out.unionByName(row)
    return out


def pool_speedup(spark, d):
    from graphsieve.plans import measures

    local, h = _pool_index(spark, d).local(), w.packed_hosts(spark, d)
    runs = measures.compare({m: search.run_fused(local, h, search.MAKERS[m]) for m in ("layered", "two_phase", "split_forest")})
    return ex.speedup(w.cut(runs), "split_forest")


def db_size_measures(spark, d):
    """Quarters of the guest database, each with its own index: response, candidates, steps, build time and features."""
    g = w.shapes(spark, d)
    part = lambda q: w.fixed(g.keep(g.vertices.select("graph_id").distinct().where(F.col("graph_id") % 4 < q)))
    return ex.sweep((({"quarter": q}, part(q)) for q in range(1, 5)), w.packed_hosts(spark, d))


def synthetic_sweep(spark, d):
    """Patterns mined from a growing share of synthetic graphs, searched in all of them."""
    family = w.kept(spark, d, "graphs-synthetic", lambda: w.fixed(w.synthetic(spark, d)))
    guests, packed = ex.mined_pool(spark, d, "synthetic", family, 0.005, 0.10, 2)
    ids = guests.vertices.select("graph_id").distinct()
    part = lambda q: w.fixed(guests.keep(ex.sample_ids(ids, q / 4)))
    return ex.sweep((({"quarter": q}, part(q)) for q in range(1, 5)), packed, ("layered", "two_phase", "split_forest"))


def build_table(spark, d):
    """Build time, its share for ordering, features and nodes of the four indexes on the order shapes."""
    rows = [(*r, r[2] / r[1] if r[1] else 0.0) for r in ex.build_table(w.shapes(spark, d))]
    return spark.createDataFrame(rows, "kind string, build_ms double, order_ms double, features long, nodes long, order_share double")


def build_table_pivot(spark, d):
    """The same table with one column for each index."""
    long = build_table(spark, d).select("kind", F.explode(F.create_map(F.lit("build_ms"), F.col("build_ms"), F.lit("features"), F.col("features").cast("double"))).alias("measure", "value"))
    return long.groupBy("measure").pivot("kind", ["shared_prefix", "layered", "split_forest", "split_forest_sampled"]).agg(F.first("value"))


def forest_sampled_against_exact(spark, d):
    """Candidates of the split forest with features mined on all guests and on a fifth of them."""
    i, h = w.shape_index(spark, d), w.packed_hosts(spark, d)
    few = w.shapes(spark, d).packed().join(ex.sample_ids(w.shapes(spark, d).vertices.select("graph_id").distinct(), 0.2), "graph_id", "left_semi")
    from graphsieve.operators import mine
    from graphsieve.plans import measures

    few = w.cut(few)
    codes = {r["code"] for r in mine.induced(few, few.count(), 0.01, 3)[0].select("code").collect()}  # bounded by the miner's max_codes
    part = i.local()
    part.mined = {f: c for f, c in part.mined.items() if c in codes}
    return measures.compare({"exact": search.run(i, h, "split_forest", summed=True), "sampled": search.run_fused(part, h, search.split_forest, summed=True)}).select("method", "answers", "candidates", "steps", "ms")


def closed_edge_patterns(spark, d):
    """Closed frequent patterns of order graphs: no pattern of one vertex more has the same support; unknown at the top size."""
    from graphsieve.operators import mine

    features, _ = w.kept(spark, d, "mined3", lambda: mine.induced(w.packed_hosts(spark, d), w.packed_hosts(spark, d).count(), 0.01, 3))
    return mine.closed(features, 3).groupBy("closed").agg(F.count("*").alias("patterns"))


def open_sessions(spark, d):
    """Guests found in whole sessions: a session's events stay in the stream's state until its gap has passed."""
    family = w.kept(spark, d, "graphs-session", lambda: w.fixed(builders.session_graph(spark, d)))
    index, _ = w.family_index(spark, d, "session", family, hi=1.0)
    return streams.search_stream(spark, d, index, gap="6 hours")


def prune_by_label_pairs(spark, d):
    """Guests all of whose label pairs occur in a host: a necessary condition, counted by host."""
    pairs = lambda g, name: ix.label_pairs(g).withColumnRenamed("graph_id", name)
    return prune.necessary(pairs(w.shapes(spark, d), "graph_id"), pairs(w.hosts(spark, d), "query_id")).groupBy("query_id").agg(F.count("*").alias("left"))


def queries(lines: str, order_v: str, order_e: str, shapes: str) -> list[tuple]:
    """``(name, query, SQL or None)``; the SQL pieces come from the caller."""
    pairs = f"with {lines}, {shapes}, {order_e}, hp as (select distinct graph_id q, la, lb from ed), gp as (select distinct graph_id g, la, lb from ed where graph_id in (select id from guest)), need as (select g, count(*) n from gp group by 1), got as (select q, g, count(*) n from hp join gp using (la, lb) group by 1, 2) select q query_id, count(*) \"left\" from got join need using (g, n) group by 1"
    return [
        ("example_backtracking", backtracking, BACKTRACKING),
        ("example_witness", witness, witness_sql(lines)),
        ("cover_optimum_small", optimum_small, OPTIMUM),
        ("largest_first_cover_orders", largest_first_orders, None),
        ("cover_cost_models", cost_models, None),
        ("prefix_survivors", prefix_survivors, None),
        ("excluded_pairs", excluded_pairs, None),
        ("retest_count", retest_count, None),
        ("shared_suffix_nodes", suffix_nodes, None),
        ("trie_paths", trie_paths, None),
        ("label_histogram", label_histogram, f"with {lines}, {order_v} select graph_id, label, count(*) n from v group by 1, 2"),
        ("contain_directed_sessions", directed_sessions, DIRECTED),
        ("pool_contain", pool_contain, None),
        ("pool_buckets", pool_buckets, None),
        ("pool_speedup", pool_speedup, None),
        ("db_size_measures", db_size_measures, None),
        ("synthetic_sweep", synthetic_sweep, None),
        ("build_table", build_table, None),
        ("build_table_pivot", build_table_pivot, None),
        ("forest_sampled_against_exact", forest_sampled_against_exact, None),
        ("closed_pattern_counts", closed_edge_patterns, None),
        ("stream_open_sessions", open_sessions, None),
        ("prune_by_label_pairs", prune_by_label_pairs, pairs),
    ]
