"""Registered queries of the engine, each with the SQL that checks it where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsieve import experiments
from graphsieve.functions import surface
from graphsieve.functions.sequence import as_text
from graphsieve.model import Graphs, GraphSpec, validate
from graphsieve.operators import catalogue as cat
from graphsieve.operators import cover as covers
from graphsieve.operators import mine, prune
from graphsieve.plans import index as ix
from graphsieve.plans import experiments as ex
from graphsieve.plans import measures, relational, search
from graphsieve.plans import workloads as w
from graphsieve.sources import builders
from graphsieve.sources.tables import scan
from graphsieve.streaming import streams

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}

# ---- SQL pieces, independent of the engine's code ----
LINES = """line as (select o_orderkey g, o_custkey c, o_orderpriority pr, l_partkey p, l_suppkey s, p_type t, r_name r, l_returnflag f
  from orders join lineitem on l_orderkey = o_orderkey join part on p_partkey = l_partkey join supplier on s_suppkey = l_suppkey
  join nation on n_nationkey = s_nationkey join region on r_regionkey = n_regionkey),
 e as (select distinct g, pr, p, s, t, r from line)"""
SHAPES = """each as (select g, pr, count(*) k, count(distinct p) kp, count(distinct s) ks, string_agg(t || '~' || r, '^' order by t || '~' || r) shape from line group by g, pr),
 guest as (select min(g) id, pr, shape, k from each where k between 1 and 2 and k = kp and k = ks group by pr, shape, k)"""
PAIRS = """two as (select a.g, a.pr, least(a.t || '~' || a.r, b.t || '~' || b.r) || '^' || greatest(a.t || '~' || a.r, b.t || '~' || b.r) shape, a.p p1, a.s s1, b.p p2, b.s s2
   from e a join e b on a.g = b.g and a.p < b.p and a.s <> b.s)"""
ANSWERS = f"""{LINES}, {SHAPES}, {PAIRS}, answer as (
 select distinct e.g query_id, id graph_id from e join guest on k = 1 and guest.pr = e.pr and shape = t || '~' || r
 union select distinct two.g, id from two join guest on k = 2 and guest.pr = two.pr and guest.shape = two.shape)"""
ORDER_V = "v as (select o_orderkey graph_id, 'O:' || o_orderpriority as label, 'a' vkey from orders union all select distinct g, 'P:' || t, 'p' || p from line union all select distinct g, 'S:' || r, 's' || s from line)"
ORDER_E = "ed as (select distinct g graph_id, 'O:' || pr la, 'P:' || t lb, p x, -1 y from line union all select distinct g, 'O:' || pr, 'S:' || r, -1, s from line union all select distinct g, 'P:' || t, 'S:' || r, p, s from line)"


def query(sql: str | None = None):
    def add(fn):
        QUERIES[fn.__name__] = fn
        if sql:
            ORACLES[fn.__name__] = sql
        return fn

    return add


def edge_labels(graphs: Graphs) -> DataFrame:
    v = graphs.vertices
    e = graphs.edges.join(v.select("graph_id", F.col("vid").alias("src"), F.col("label").alias("x")), ["graph_id", "src"]).join(v.select("graph_id", F.col("vid").alias("dst"), F.col("label").alias("y")), ["graph_id", "dst"])
    return e.groupBy("graph_id", F.least("x", "y").alias("la"), F.greatest("x", "y").alias("lb")).agg(F.count("*").alias("n"))


# ---- graph families ----
@query(f"with {LINES} select o_orderkey graph_id, 'a' || lpad(cast(o_orderkey as varchar), 12, '0') vkey, 'O:' || o_orderpriority as label from orders union select g, 'p' || lpad(cast(p as varchar), 12, '0'), 'P:' || t from line union select g, 's' || lpad(cast(s as varchar), 12, '0'), 'S:' || r from line")
def order_graph_vertices(spark, d):
    return builders.order_graph(spark, d).vertices.select("graph_id", "vkey", "label")


@query(f"with {LINES}, {ORDER_E} select graph_id, la, lb, count(*) n from ed group by 1, 2, 3")
def order_graph_edges(spark, d):
    return edge_labels(w.hosts(spark, d))


@query(f"with {LINES}, b as (select distinct g, p_brand t, l_partkey p from line join part on p_partkey = p join lineitem on l_orderkey = g and l_partkey = p) select t as label, count(*) n from (select distinct g, p, 'P:' || t t from b) group by 1")
def order_graph_brand_labels(spark, d):
    return builders.order_graph(spark, d, brand=True).vertices.where(F.col("label").startswith("P:")).groupBy("label").agg(F.count("*").alias("n"))


@query(f"""with {LINES}, v as (select c, count(distinct p) + count(distinct s) k from line group by 1), o as (select o_custkey c, count(*) k from orders group by 1),
 m as (select c, count(*) m from (select distinct c, g, p, -1 s from line union all select distinct c, g, -1, s from line union all select distinct c, -1, p, s from line) group by 1)
 select o.c graph_id, o.k + coalesce(v.k, 0) n, coalesce(m.m, 0) m from o left join v on v.c = o.c left join m on m.c = o.c""")
def customer_graph_profile(spark, d):
    g = builders.customer_graph(spark, d)
    return Graphs(g.vertices, g.edges).profile()


SESSION = "s as (select event_id, ts, event_type, user_id * 100000 + cast(floor(epoch(ts) / {sec}) as bigint) graph_id from events), l as (select *, lag(event_id) over (partition by graph_id order by ts, event_id) p, lag(event_id) over (partition by graph_id, event_type order by ts, event_id) q from s), ed as (select graph_id, p a, event_id b from l where p is not null union select graph_id, q, event_id from l where q is not null)"


@query(f"with {SESSION.format(sec=604800)} select ed.graph_id, least('E:' || x.event_type, 'E:' || y.event_type) la, greatest('E:' || x.event_type, 'E:' || y.event_type) lb, count(*) n from ed join s x on x.event_id = a join s y on y.event_id = b group by 1, 2, 3")
def session_graph_edges(spark, d):
    return edge_labels(builders.session_graph(spark, d))


@query("with l as (select conv_id g, turn, role, lag(turn) over (partition by conv_id order by turn) p, lag(turn) over (partition by conv_id, role order by turn) q from conversations), ed as (select g, p a, turn b from l where p is not null union select g, q, turn from l where q is not null) select g graph_id, least('R:' || x.role, 'R:' || y.role) la, greatest('R:' || x.role, 'R:' || y.role) lb, count(*) n from ed join conversations x on x.conv_id = g and x.turn = a join conversations y on y.conv_id = g and y.turn = b group by 1, 2, 3")
def dialogue_graph_edges(spark, d):
    return edge_labels(builders.dialogue_graph(spark, d))


@query("select a.vec_id a, b.vec_id b from embeddings a join embeddings b on a.vec_id < b.vec_id where list_cosine_similarity(cast(a.embedding as double[]), cast(b.embedding as double[])) >= 0.377")
def similarity_graph_edges(spark, d):
    return builders.similarity_edges(spark, d)


@query()
def word_graph_profile(spark, d):
    return builders.word_graph(spark, d).profile()


@query()
def dom_tag_counts(spark, d):
    return builders.dom_graph(spark, d).vertices.groupBy("label").agg(F.count("*").alias("n"))


@query(f"with {LINES}, {ORDER_V}, {ORDER_E}, n as (select graph_id, count(*) n from v group by 1), m as (select graph_id, count(*) m from ed group by 1) select n.graph_id, n, coalesce(m, 0) m from n left join m using (graph_id)")
def graph_profile(spark, d):
    return w.hosts(spark, d).profile()


@query()
def density_by_family(spark, d):
    fams = {"order": w.hosts(spark, d), "session": builders.session_graph(spark, d), "dialogue": builders.dialogue_graph(spark, d), "dom": builders.dom_graph(spark, d), "synthetic": w.synthetic(spark, d)}
    out = None
    for name, g in fams.items():
        row = g.totals().select(F.lit(name).alias("family"), "graphs", "n", "m", F.round(F.col("m") / F.col("n"), 6).alias("density"))
        out = row if out is None else out.unionByName(row)
    return out


@query("""select 'loop' problem, count(*) graphs from orders where o_orderpriority = '1-URGENT' union all select 'missing vertex', count(*) from orders where o_orderstatus = 'P'
 union all select 'order', count(*) from orders where o_orderstatus = 'P'""")
def model_problems(spark, d):
    """The order graphs are sound; loops put into urgent orders and loose edges into partly shipped ones are found, nothing else."""
    g, o = w.hosts(spark, d), scan(spark, d, "orders", ["o_orderkey", "o_orderpriority", "o_orderstatus"])
    edge = lambda rows, src, dst: rows.select(F.col("o_orderkey").alias("graph_id"), F.lit(src).alias("src"), F.lit(dst).alias("dst"), F.lit(0).alias("elabel"))
    bad = edge(o.where("o_orderpriority = '1-URGENT'"), 0, 0).unionByName(edge(o.where("o_orderstatus = 'P'"), 1_000_000, 0))
    return validate(Graphs(g.vertices, g.edges.select("graph_id", "src", "dst", "elabel").unionByName(bad))).groupBy("problem").agg(F.count_distinct("graph_id").alias("graphs"))


LCG = "((({seed}) * 1103515245 + {add}) % 2147483648)"


@query(f"""with v as (select o_orderkey graph_id, vid, {LCG.format(seed='o_orderkey * 64 + vid', add=12345 + 7919)} r from orders, range(30) x(vid))
 select graph_id, 30::bigint n, 39::bigint m, sum((vid + 1) * ((r // 65536) % 10))::bigint mark from v group by 1""")
def synthetic_profile(spark, d):
    """Sizes of the synthetic graphs, and a sum over the labels by vertex."""
    g = w.synthetic(spark, d)
    mark = g.vertices.groupBy("graph_id").agg(F.sum((F.col("vid") + 1) * F.substring("label", 2, 9).cast("long")).alias("mark"))
    return g.profile().join(mark, "graph_id").select("graph_id", "n", "m", "mark")


# ---- statistics and mining ----
@query(f"with {LINES}, {ORDER_V} select label, count(distinct graph_id) n_graphs from v group by 1")
def label_frequency(spark, d):
    return ix.label_frequency(w.hosts(spark, d))


@query(f"with {LINES}, {ORDER_E} select la, lb, count(distinct graph_id) n_graphs from ed group by 1, 2")
def edge_label_frequency(spark, d):
    return ix.edge_label_frequency(w.hosts(spark, d))


@query(f"with {LINES}, {ORDER_E}, c as (select la, lb, count(distinct graph_id) n from ed group by 1, 2) select la, lb, n n_graphs, dense_rank() over (order by n) as rarity from c")
def rarity_rank(spark, d):
    from pyspark.sql import Window as W

    return ix.edge_label_frequency(w.hosts(spark, d)).withColumn("rarity", F.dense_rank().over(W.orderBy("n_graphs")))


def _mined(spark, d):
    return w.kept(spark, d, "mined3", lambda: mine.induced(w.packed_hosts(spark, d), w.packed_hosts(spark, d).count(), 0.01, 3))


N_ORDERS = "(select count(*) from orders)"
MINED = f"""with {LINES}, {ORDER_E}, o as (select distinct g, pr, p, s, t, r from line),
 pp as (select distinct g, pr, p, t from line), ss as (select distinct g, pr, s, r from line),
 code as (
 select distinct graph_id, la || ',' || lb || '|0-1' code from ed
 union select distinct g, 'O:' || pr || ',P:' || t || ',S:' || r || '|0-1,0-2,1-2' from o
 union select distinct a.g, 'O:' || a.pr || ',P:' || a.t || ',S:' || b.r || '|0-1,0-2' from pp a join ss b on a.g = b.g where not exists (select 1 from o where o.g = a.g and o.p = a.p and o.s = b.s)
 union select distinct a.g, 'O:' || a.pr || ',P:' || least(a.t, b.t) || ',P:' || greatest(a.t, b.t) || '|0-1,0-2' from pp a join pp b on a.g = b.g and a.p < b.p
 union select distinct a.g, 'O:' || a.pr || ',S:' || least(a.r, b.r) || ',S:' || greatest(a.r, b.r) || '|0-1,0-2' from ss a join ss b on a.g = b.g and a.s < b.s
 union select distinct a.g, 'P:' || least(a.t, b.t) || ',P:' || greatest(a.t, b.t) || ',S:' || a.r || '|0-2,1-2' from o a join o b on a.g = b.g and a.s = b.s and a.p < b.p
 union select distinct a.g, 'P:' || a.t || ',S:' || least(a.r, b.r) || ',S:' || greatest(a.r, b.r) || '|0-1,0-2' from o a join o b on a.g = b.g and a.p = b.p and a.s < b.s)"""


@query(f"{MINED} select code, count(*) support from code group by 1 having count(*) >= 0.01 * {N_ORDERS}")
def mined_induced_3(spark, d):
    return _mined(spark, d)[0].select("code", "support")


@query(f"{MINED} select code, count(*) support from code where code like '%|0-1' group by 1 having count(*) >= 0.01 * {N_ORDERS}")
def edge_feature_support(spark, d):
    return _mined(spark, d)[0].where("size = 2").select("code", "support")


@query(f"{MINED} select code, count(*) support from code where code like '%1-2' and code like '%0-1,0-2,%' group by 1 having count(*) >= 0.01 * {N_ORDERS}")
def triangle_feature_support(spark, d):
    return _mined(spark, d)[0].where("size = 3 and edges = 3").select("code", "support")


@query(f"{MINED} select code, count(*) support from code where split_part(code, '|', 2) like '%,%' and split_part(code, '|', 2) <> '0-1,0-2,1-2' group by 1 having count(*) >= 0.01 * {N_ORDERS}")
def path_feature_support(spark, d):
    return _mined(spark, d)[0].where("size = 3 and edges = 2").select("code", "support")


@query(f"""with {LINES}, {ORDER_E}, k as (
 select distinct graph_id g, la || ',' || lb || '|0-1' code from ed
 union select distinct a.graph_id, a.la || ',' || least(a.lb, b.lb) || ',' || greatest(a.lb, b.lb) || '|0-1,0-2' from ed a join ed b on a.graph_id = b.graph_id and a.la like 'O%' and b.la like 'O%' and (a.x, a.y) < (b.x, b.y)
 union select distinct e.g, 'O:' || e.pr || ',P:' || e.t || ',S:' || e.r || '|0-1,1-2' from e
 union select distinct e.g, 'O:' || e.pr || ',P:' || e.t || ',S:' || e.r || '|0-2,1-2' from e
 union select distinct a.g, 'P:' || a.t || ',S:' || least(a.r, b.r) || ',S:' || greatest(a.r, b.r) || '|0-1,0-2' from e a join e b on a.g = b.g and a.p = b.p and a.s < b.s
 union select distinct a.g, 'P:' || least(a.t, b.t) || ',P:' || greatest(a.t, b.t) || ',S:' || a.r || '|0-2,1-2' from e a join e b on a.g = b.g and a.s = b.s and a.p < b.p)
 select code, count(*) support from k group by 1 having count(*) between 0.005 * {N_ORDERS} and 0.1 * {N_ORDERS}""")
def mined_edge_growth_2(spark, d):
    return mine.edge_growth(w.packed_hosts(spark, d), w.packed_hosts(spark, d).count()).select("code", "support")


@query()
def closed_patterns(spark, d):
    return mine.closed(_mined(spark, d)[0], 3)


@query()
def discriminative_features(spark, d):
    f, o = _mined(spark, d)
    return mine.discriminative(f, o, 1.5).select("code", "support")


@query()
def common_induced_parts(spark, d):
    packed = w.shapes(spark, d).packed()
    return mine.induced(packed, 1, 0.0, 3, min_owners=2)[0].select("code", "size", "support")


@query(f"with {LINES}, {SHAPES}, x as (select distinct id graph_id, 'O:' || guest.pr || ',P:' || t || ',S:' || r || '|0-1,0-2,1-2' code from guest join line on g = id) select graph_id, code from x where code in (select code from x group by 1 having count(*) >= 0.01 * (select count(*) from guest))")
def master_sets(spark, d):
    i = w.shape_index(spark, d)
    f = i.features.where("size = 3 and edges = 3").select("feature_id", "code")
    return i.occurrences.join(F.broadcast(f), "feature_id").select("graph_id", "code")


@query()
def member_witness_lists(spark, d):
    i = w.shape_index(spark, d)
    return prune.lists(i.occurrences, i.cover)


# ---- covers ----
@query(f"{ex.PICKS} select f::int feature_id, unnest(own)::int graph_id from picked where rule = 'average'")
def cover_example(spark, d):
    """The greedy cover of each region's nations by the market segments in which they have many customers."""
    return ex.segment_covers(spark, d)[0].selectExpr("cast(feature_id as int) feature_id", "cast(graph_id as int) graph_id")


@query(f"""{ex.PICKS}, {ex.BEST} select b.region, (select coalesce(sum(c * (len(own) - 1)), 0)::double from picked p where p.region = b.region and rule = 'average') greedy,
 (select coalesce(sum(c * (len(own) - 1)), 0)::double from picked p where p.region = b.region and rule = 'cost') largest_first, optimum from best b""")
def cover_example_gains(spark, d):
    """Gain of both rules and the best gain of any disjoint cover, by region."""
    greedy, largest, sets = ex.segment_covers(spark, d, gains=True)
    best = ex.segment_optima(sets)
    return best.join(greedy.toDF("region", "greedy"), "region").join(largest.toDF("region", "largest_first"), "region").select("region", "greedy", "largest_first", "optimum")


@query(f"with {LINES}, {SHAPES} select id graph_id from guest")
def greedy_cover_orders(spark, d):
    """Every guest once: the cover is disjoint and complete."""
    return w.shape_index(spark, d).cover.select("graph_id")


@query()
def cover_gain_compare(spark, d):
    out = None
    for rule in ("average", "cost"):
        i = w.shape_index(spark, d, rule=rule)
        row = covers.gain(i.cover, covers.cost(i.features)).agg(F.sum("gain").alias("gain"), F.count("*").alias("groups")).withColumn("rule", F.lit(rule))
        out = row if out is None else out.unionByName(row)
    return out


@query()
def running_gain(spark, d):
    i = w.shape_index(spark, d)
    return cat.running_gain(covers.gain(i.cover, covers.cost(i.features)))


# ---- sequences and tries ----
@query(f"""with {LINES}, {SHAPES}, x as (select id, guest.pr, p, s, t, r, 1 + row_number() over (partition by id order by p) pos from guest join line on g = id)
 select id graph_id, 'O:' || pr || '/0/0;' || string_agg('P:' || t || '/1/0', ';' order by p) || ';' || string_agg('S:' || r || '/1/0+' || pos || '/0', ';' order by s) as seq from x group by id, pr""")
def growth_sequences(spark, d):
    return w.cut(w.shapes(spark, d).packed()).select("graph_id", surface.growth_sequence("labels", "nbrs").alias("seq"))


@query()
def rare_first_sequences(spark, d):
    text = F.udf(lambda rows: as_text(ix.from_rows(rows)))
    return w.shape_index(spark, d).sequences.select("graph_id", "feature_id", "prefix", text("seq").alias("seq"))


@query()
def trie_nodes_by_depth(spark, d):
    return measures.trie_stats(ix.trie_nodes(w.shape_index(spark, d).sequences))


@query()
def trie_sharing_saved(spark, d):
    s = w.shape_index(spark, d).sequences
    return measures.entries_saved(ix.trie_nodes(s), s)


@query(f"with {LINES}, {SHAPES}, part_of as (select id, count(*) n from guest join line on g = id group by 1) select id graph_id, (2 * n + 1)::int entries, 'O:' || guest.pr hub from part_of join guest using (id)")
def index_guests(spark, d):
    """Every guest once, with its entries and its hub."""
    return w.shape_index(spark, d).sequences.select("graph_id", F.size("seq").alias("entries"), F.expr("filter(seq, e -> e.label like 'O:%')[0].label").alias("hub"))


@query()
def index_size(spark, d):
    i = w.shape_index(spark, d)
    levels = ix.feature_levels(i.codes, i.rare)
    trie, depth = ix.layered_trie(local := i.local(), ix.guest_hosts(local))
    rows = [("shared_prefix", len(i.codes), sum(1 for f in local.groups for _ in local.groups[f]), 1), ("layered", len(i.codes), sum(1 for _ in trie.walk()), depth), ("split_forest", len(i.mined), 0, 1), ("levels", sum(map(len, levels)), 0, len(levels))]
    return spark.createDataFrame(rows, "kind string, features long, nodes long, levels long")


# ---- searches: all methods must return the same answers ----
def _contain(method: str):
    def run(spark, d):
        return search.search(w.shape_index(spark, d), w.packed_hosts(spark, d), method, "fused")

    run.__name__ = f"contain_{method}"
    return run


for _m in search.METHODS:
    if _m != "naive":
        query(f"with {ANSWERS} select query_id, graph_id from answer")(_contain(_m))


@query(f"with {ANSWERS} select query_id, graph_id from answer")
def contain_naive(spark, d):
    return search.search(w.shape_index(spark, d), w.packed_hosts(spark, d), "naive", "fused")


@query(f"with {ANSWERS} select query_id, graph_id from answer")
def contain_layered_staged(spark, d):
    return search.staged(w.shape_index(spark, d), w.packed_hosts(spark, d), layered_=True)


@query(f"with {ANSWERS} select query_id, graph_id from answer")
def contain_staged(spark, d):
    return search.staged(w.shape_index(spark, d), w.packed_hosts(spark, d))


@query(f"with {ANSWERS} select query_id, graph_id from answer")
def contain_relational(spark, d):
    return relational.match(w.shape_index(spark, d).sequences, w.hosts(spark, d))


@query(f"""with {LINES}, {SHAPES}, {PAIRS} select distinct e.g query_id, id graph_id from e join guest on k = 1 and guest.pr = e.pr and shape = t || '~' || r
 union select distinct two.g, id from two join guest on k = 2 and guest.pr = two.pr and guest.shape = two.shape
 where not exists (select 1 from e x where x.g = two.g and x.p = p1 and x.s = s2) and not exists (select 1 from e x where x.g = two.g and x.p = p2 and x.s = s1)""")
def contain_induced(spark, d):
    return relational.match(w.shape_index(spark, d).sequences, w.hosts(spark, d), induced=True)


@query(f"""with {LINES}, {SHAPES}, {PAIRS} select e.g query_id, id graph_id, count(*) n_mappings from e join guest on k = 1 and guest.pr = e.pr and shape = t || '~' || r group by 1, 2
 union all select two.g, id, count(*) * (case when split_part(guest.shape, '^', 1) = split_part(guest.shape, '^', 2) then 2 else 1 end) from two join guest on k = 2 and guest.pr = two.pr and guest.shape = two.shape group by two.g, id, guest.shape""")
def all_mappings_count(spark, d):
    return relational.match(w.shape_index(spark, d).sequences, w.hosts(spark, d), "all")


def _spec_index(spark, d, spec: GraphSpec, name: str, lines: int = 1):
    def make():
        hosts = w.directed_hosts(spark, d) if spec == GraphSpec(directed=True) else w.stored(builders.packed_stars(spark, d, spec=spec))
        ids = w.shapes(spark, d, lines).vertices.select("graph_id").distinct()
        packed, guests = w.cut(hosts.join(ids, "graph_id", "left_semi")), w.shapes(spark, d, lines)  # label statistics know no direction
        rare = ix.rarity(guests)
        seqs = w.cut(ix.encode_guests(packed, packed.select("graph_id", (-1 - F.col("graph_id")).alias("feature_id")), {}, rare))
        index = ix.Index(None, spark.createDataFrame([], "feature_id long, graph_id long"), None, seqs, rare)
        return index, hosts

    return w.kept(spark, d, name, make)


FLAGGED = """fe as (select g, pr, p, s, t, r, min(case f when 'A' then 1 when 'N' then 2 else 3 end) f from line group by 1, 2, 3, 4, 5, 6),
 fg as (select id, guest.pr, k, string_agg(t || '~' || r || '~' || f, '^' order by t || '~' || r || '~' || f) shape from guest join fe on g = id group by 1, 2, 3),
 f2 as (select a.g, a.pr, least(a.t || '~' || a.r || '~' || a.f, b.t || '~' || b.r || '~' || b.f) || '^' || greatest(a.t || '~' || a.r || '~' || a.f, b.t || '~' || b.r || '~' || b.f) shape
   from fe a join fe b on a.g = b.g and a.p < b.p and a.s <> b.s)"""


@query(f"""with {LINES}, {SHAPES}, {FLAGGED} select distinct h.g query_id, id graph_id from fg join fe h on k = 1 and h.pr = fg.pr and fg.shape = h.t || '~' || h.r || '~' || h.f
 union select distinct f2.g, id from fg join f2 on k = 2 and f2.pr = fg.pr and f2.shape = fg.shape""")
def contain_edge_labelled(spark, d):
    index, hosts = _spec_index(spark, d, GraphSpec(edge_labelled=True), "flagged", 2)
    return search.search(index, hosts, "naive", "fused")


@query(f"with {ANSWERS} select query_id, graph_id from answer")
def contain_directed(spark, d):
    index, hosts = _spec_index(spark, d, GraphSpec(directed=True), "directed", 2)
    return search.search(index, hosts, "naive", "fused")


AGREE = tuple(m for m in search.METHODS if m != "naive")


@query(f"with {ANSWERS} select m as \"method\", count(*) answers, sum(query_id % 1000 * (graph_id % 1000))::bigint mark from answer, (values {', '.join(f"('{m}')" for m in AGREE)}) x(m) group by 1")
def methods_agree(spark, d):
    """Answers of every method, counted, with a sum over both ids."""
    i, h, out = w.shape_index(spark, d), w.packed_hosts(spark, d), None
    for m in AGREE:
        got = search.search(i, h, m, "fused").agg(F.count("*").alias("answers"), F.sum(F.col("query_id") % 1000 * (F.col("graph_id") % 1000)).alias("mark")).withColumn("method", F.lit(m))
        out = got if out is None else out.unionByName(got)
    return out


@query()
def contain_exclusion_filter_log(spark, d):
    """The filter baseline with features chosen on a query log: every order is an earlier query."""
    i, h = w.shape_index(spark, d), w.packed_hosts(spark, d)
    picks = search.query_log_features(h, i)
    method = search.exclusion_filter(i.local(), picks)
    return search.by_form(h, lambda each: search._run_made(method, each).select("query_id", "candidates", F.size("answers").alias("answers")))


@query()
def contain_split_forest_sampled(spark, d):
    """Split forest whose features are mined on a hash sample of the guests and counted again on all."""
    guests = w.shapes(spark, d)
    ids = guests.vertices.select("graph_id").distinct().where(F.pmod(F.xxhash64("graph_id"), F.lit(100)) < 20)
    sample = guests.keep(ids).packed()
    found, _ = mine.induced(sample, sample.count(), 0.02, 3)
    i = w.shape_index(spark, d)
    codes = {r["code"] for r in found.select("code").collect()}  # bounded by the miner's max_codes
    local = i.local()
    local.mined = {f: c for f, c in local.mined.items() if c in codes}
    return search.run_fused(local, w.packed_hosts(spark, d), search.split_forest).select("query_id", "candidates", F.size("answers").alias("answers"))


# ---- measures and experiments ----
@query(f"with {ANSWERS} select o_orderkey query_id, count(graph_id) answers from orders left join answer on query_id = o_orderkey group by 1")
def answer_size(spark, d):
    return search.run(w.shape_index(spark, d), w.packed_hosts(spark, d)).select("query_id", F.size("answers").cast("long").alias("answers"))


@query(f"with {ANSWERS}, n as (select o_orderkey, count(graph_id) k from orders left join answer on query_id = o_orderkey group by 1) select least(k // 5, 4)::int as bucket, count(*) hosts from n group by 1")
def answer_size_bucket(spark, d):
    return measures.by_bucket(search.run(w.shape_index(spark, d), w.packed_hosts(spark, d)), 5).select("bucket", "hosts")


@query()
def candidate_size_by_bucket(spark, d):
    i, h, out = w.shape_index(spark, d), w.packed_hosts(spark, d), None
    for m in ("layered", "two_phase", "two_phase_no_witness", "split_forest", "exclusion_filter"):
        row = measures.by_bucket(search.run(i, h, m, summed=True), 5).select(F.lit(m).alias("method"), "bucket", "hosts", "mean_answers", "mean_candidates", "mean_steps", "mean_ms")
        out = row if out is None else out.unionByName(row)
    return out


@query()
def method_steps(spark, d):
    i, h = w.shape_index(spark, d), w.packed_hosts(spark, d)
    got = measures.compare({m: search.run(i, h, m) for m in search.METHODS if m != "naive"})
    return got.select("method", "hosts", "answers", "candidates", "steps", "retests", "step_ratio")


@query()
def order_ablation(spark, d):
    h = w.packed_hosts(spark, d)
    got = measures.compare({how: search.run(w.shape_index(spark, d, how=how), h, "two_phase") for how in ("rare", "common", "id", "bfs")})
    return got.select("method", "answers", "steps", "step_ratio")


@query(f"""with {ANSWERS} select q as quarter, count(*) answers from answer join (values (1), (2), (3), (4)) x(q) on graph_id % 4 < q group by 1""")
def db_size_sweep(spark, d):
    i, h, out = w.shape_index(spark, d), w.packed_hosts(spark, d), None
    for q in range(1, 5):
        part = ix.Index(i.features, i.occurrences, i.cover, i.sequences.where(F.col("graph_id") % 4 < q), i.rare, i.codes, i.mined)
        row = measures.totals(search.run(part, h, summed=True)).select(F.lit(q).alias("quarter"), "answers")
        out = row if out is None else out.unionByName(row)
    return out


@query(f"with {ANSWERS} select k as lines, count(*) answers from answer join guest on id = graph_id group by 1")
def guest_size_sweep(spark, d):
    answers = search.search(w.shape_index(spark, d), w.packed_hosts(spark, d), "layered", "fused")
    size = w.shape_index(spark, d).sequences.select("graph_id", ((F.size("seq") - 1) / 2).cast("long").alias("lines"))
    return answers.join(size, "graph_id").groupBy("lines").agg(F.count("*").alias("answers"))


def customer_sweep(spark, d, h: DataFrame, sizes=range(1, 6), methods=ex.METHODS) -> DataFrame:
    """Totals of every method and the build time, one database for each number of lines, searched in the packed hosts ``h``."""
    return ex.sweep((({"lines": k, "vertices": 2 * k + 1}, w.fixed(builders.order_shapes(spark, d, k, k, search.one_each(w.packed_hosts(spark, d))))) for k in sizes), h, methods)


def _packed_customers(spark, d) -> DataFrame:
    return w.kept(spark, d, "packed-customers", lambda: w.stored(builders.packed_stars(spark, d, "cust")))


@query()
def guest_size_sweep_customers(spark, d):
    """Guests of 3, 5, 7, 9 and 11 vertices in customer graphs."""
    return customer_sweep(spark, d, _packed_customers(spark, d), methods=("layered", "two_phase", "exclusion_filter"))


@query()
def guest_size_sweep_forest(spark, d):
    """The same by the split forest, whose common parts grow many with the size of the guests."""
    return customer_sweep(spark, d, _packed_customers(spark, d), methods=("split_forest",))


@query()
def build_cost(spark, d):
    watch, guests = measures.Stopwatch(), w.shapes(spark, d)
    packed = watch.time("pack", lambda: w.cut(guests.packed()))
    f, o = watch.time("mine", lambda: ix.number_features(*mine.induced(packed, packed.count(), 0.01, 3)))
    chosen = watch.time("cover", lambda: covers.greedy(o, covers.cost(f)))
    codes = {r["feature_id"]: r["code"] for r in f.collect()}
    rare = watch.time("order", lambda: ix.rarity(guests))
    seqs = watch.time("encode", lambda: w.cut(ix.encode_guests(packed, covers.solo(chosen, packed), codes, rare)))
    watch.time("trie", lambda: ix.trie_nodes(seqs).count())
    return watch.table(spark)


def _family(name, make):
    def graphs(spark, d):
        got = make(spark, d)
        return w.fixed(got) if isinstance(got, Graphs) else w.stored(got)

    def run(spark, d):
        index, packed = w.family_index(spark, d, name, w.kept(spark, d, f"graphs-{name}", lambda: graphs(spark, d)), hi=1.0)
        return search.search(index, packed, "layered", "fused")

    run.__name__ = f"{name}_contain"
    return run


for _name, _make in (("session", builders.session_graph), ("dialogue", builders.dialogue_graph), ("dom", builders.packed_doms), ("similarity", w.similarity_graph), ("synthetic", w.synthetic)):
    query()(_family(_name, _make))


@query()
def customer_contain(spark, d):
    return search.search(w.shape_index(spark, d), _packed_customers(spark, d), "layered", "fused")


# ---- operators ----
@query(f"with {LINES}, {ORDER_V}, {ORDER_E}, n as (select graph_id, count(*) n from v group by 1), m as (select graph_id, count(*) m from ed group by 1), h as (select n.graph_id, n, coalesce(m, 0) m from n left join m using (graph_id)), s as (select distinct n, m from h) select s.n, s.m, (select count(*) from h where h.n = s.n and h.m = s.m) guests, (select count(*) from h where h.n >= s.n and h.m >= s.m) hosts from s")
def theta_size_pairs(spark, d):
    p = w.hosts(spark, d).profile()
    return cat.theta_size_pairs(p, p)


@query("""select l_orderkey, l_linenumber, lo, hi from (select l_orderkey, l_linenumber, l_quantity::int q from lineitem)
 join (select distinct (o_orderkey % 50)::int lo, (o_orderkey % 50 + 1)::int hi from orders) on q between lo and hi""")
def range_join_sizes(spark, d):
    """Every line with each distinct interval of the orders that holds its quantity."""
    left = scan(spark, d, "lineitem", ["l_orderkey", "l_linenumber", "l_quantity"]).withColumn("q", F.col("l_quantity").cast("int"))
    right = scan(spark, d, "orders", ["o_orderkey"]).select((F.col("o_orderkey") % 50).cast("int").alias("lo"), (F.col("o_orderkey") % 50 + 1).cast("int").alias("hi")).distinct()
    return cat.range_join(left, right, "q", "lo", "hi", 8).select("l_orderkey", "l_linenumber", "lo", "hi")


@query("""with h as (select l_quantity::int q, count(*) k from lineitem group by 1)
 select o_orderkey, coalesce(sum(k), 0)::bigint as lines from orders left join h on q between (o_orderkey % 50)::int and (o_orderkey % 50 + 1)::int group by 1""")
def range_join_counts(spark, d):
    """All lines against the intervals of all orders: lines met by each order.  Orders with one interval share a row of the join."""
    left = scan(spark, d, "lineitem", ["l_quantity"]).withColumn("q", F.col("l_quantity").cast("int")).groupBy("q").agg(F.count("*").alias("k"))
    orders = scan(spark, d, "orders", ["o_orderkey"]).withColumn("lo", (F.col("o_orderkey") % 50).cast("int")).withColumn("hi", (F.col("o_orderkey") % 50 + 1).cast("int"))
    met = cat.range_join(left, orders.select("lo", "hi").distinct(), "q", "lo", "hi", 8).groupBy("lo", "hi").agg(F.sum("k").alias("lines"))
    return orders.join(met, ["lo", "hi"], "left").select("o_orderkey", F.coalesce("lines", F.lit(0)).cast("long").alias("lines"))


@query("select event_id, lag(event_type) over (partition by user_id order by ts, event_id) previous from events")
def asof_previous_event(spark, d):
    return cat.asof_previous(scan(spark, d, "events", ["event_id", "ts", "user_id", "event_type"]), "user_id", "ts", "event_type", "event_id").select("event_id", "previous")


@query("select x.user_id, x.event_id a, y.event_id b from events x join events y on x.user_id = y.user_id and y.ts > x.ts and y.ts - x.ts <= interval 1 hour")
def interval_join_events(spark, d):
    e = scan(spark, d, "events", ["event_id", "ts", "user_id"])
    return cat.interval_join(e, e, "user_id", "ts", 3600)


@query("select distinct o_orderkey graph_id from orders where o_orderpriority = '1-URGENT'")
def semi_label_hosts(spark, d):
    return cat.semi_by_label(w.hosts(spark, d).vertices, "O:1-URGENT")


@query("select distinct o_orderkey graph_id from orders where o_orderpriority <> '1-URGENT'")
def anti_label_hosts(spark, d):
    return cat.anti_by_label(w.hosts(spark, d).vertices, "O:1-URGENT")


@query(f"with {LINES}, x as (select distinct g, r from line) select g graph_id from x group by 1 having count(*) = (select count(distinct r) from x)")
def division_regions(spark, d):
    v = w.hosts(spark, d).vertices.where(F.col("label").startswith("S:"))
    return cat.division(v, v, "graph_id", "label")


@query(f"with {LINES} select g graph_id, count(*) triangles from e group by 1")
def triangle_counts(spark, d):
    return cat.triangles(w.hosts(spark, d).edges)


@query(f"{MINED}, c as (select code, count(*) support from code group by 1 having count(*) >= 0.01 * {N_ORDERS}) select code, support, row_number() over (order by support desc, code) row_no, dense_rank() over (order by support desc) dense, ntile(4) over (order by support desc, code) quartile from c")
def rank_features(spark, d):
    return cat.rank_features(_mined(spark, d)[0])


@query(f"{MINED}, c as (select code, count(*) support from code group by 1) select code, support from c order by support desc, code limit 20")
def topk_features(spark, d):
    return cat.top_k(_mined(spark, d)[0].select("code", "support"), 20, F.desc("support"), "code")


@query(f"with {ANSWERS}, r as (select *, row_number() over (partition by query_id order by graph_id) n from answer) select query_id, graph_id from r where n <= 3")
def topk_per_host(spark, d):
    return cat.top_k(search.search(w.shape_index(spark, d), w.packed_hosts(spark, d), "layered", "fused"), 3, "graph_id", per="query_id")


@query(f"with {ANSWERS} select query_id, graph_id from answer intersect select query_id, graph_id from answer where graph_id % 2 = 0")
def setop_intersect(spark, d):
    a = search.search(w.shape_index(spark, d), w.packed_hosts(spark, d), "layered", "fused")
    return a.intersect(a.where("graph_id % 2 = 0"))


@query(f"with {ANSWERS} select query_id, graph_id from answer except select query_id, graph_id from answer where graph_id % 2 = 0")
def setop_except(spark, d):
    a = search.search(w.shape_index(spark, d), w.packed_hosts(spark, d), "layered", "fused")
    return a.exceptAll(a.where("graph_id % 2 = 0"))


@query("select cast(json_extract(props, '$.k') as bigint) k, count(*) n from events group by 1")
def json_props_histogram(spark, d):
    return scan(spark, d, "events", ["props"]).select(F.get_json_object("props", "$.k").cast("long").alias("k")).groupBy("k").agg(F.count("*").alias("n"))


MEASURE = f"{ANSWERS}, m as (select o_orderpriority pr, o_orderstatus st, graph_id from answer join orders on o_orderkey = query_id)"


def _measure(spark, d):
    o = scan(spark, d, "orders", ["o_orderkey", "o_orderpriority", "o_orderstatus"]).toDF("query_id", "pr", "st")
    return search.search(w.shape_index(spark, d), w.packed_hosts(spark, d), "layered", "fused").join(o, "query_id")


@query(f"with {MEASURE} select pr, st, count(*) n from m group by cube (pr, st)")
def measures_cube(spark, d):
    return _measure(spark, d).cube("pr", "st").agg(F.count("*").alias("n"))


@query(f"with {MEASURE} select pr, st, count(*) n from m group by rollup (pr, st)")
def measures_rollup(spark, d):
    return _measure(spark, d).rollup("pr", "st").agg(F.count("*").alias("n"))


@query(f"with {MEASURE} select pr, st, count(*) n from m group by grouping sets ((pr), (st))")
def measures_grouping_sets(spark, d):
    return _measure(spark, d).groupingSets([[F.col("pr")], [F.col("st")]], "pr", "st").agg(F.count("*").alias("n"))


@query(f"with {MEASURE} select pr, count(*) filter (where st = 'F') \"F\", count(*) filter (where st = 'O') \"O\", count(*) filter (where st = 'P') \"P\" from m group by 1")
def bucket_pivot(spark, d):
    return _measure(spark, d).groupBy("pr").pivot("st", ["F", "O", "P"]).agg(F.count(F.lit(1))).na.fill(0)


@query("with l as (select *, case when epoch_us(ts) - epoch_us(lag(ts) over (partition by user_id order by ts, event_id)) <= 21600000000 then 0 else 1 end n from events), s as (select user_id, sum(n) over (partition by user_id order by ts, event_id rows unbounded preceding) session from l) select user_id, cast(session as bigint) as session, count(*) events from s group by 1, 2")
def gap_sessions(spark, d):
    return cat.gap_sessions(scan(spark, d, "events", ["event_id", "ts", "user_id"]), 21600)


# ---- streams ----
@query("select user_id, cast(floor(epoch(ts) / 604800) as bigint) slot, count(*) events from events group by 1, 2")
def stream_tumbling_sessions(spark, d):
    got = streams.run_to_table(streams.windows(streams.event_stream(spark, d), "tumbling"), "complete")
    return got.select("user_id", F.floor(F.unix_timestamp("start") / 604800).alias("slot"), "events")


@query()
def stream_sliding_sessions(spark, d):
    return streams.closed_windows(spark, d, "sliding")


@query()
def stream_session_windows(spark, d):
    return streams.closed_windows(spark, d, "session")


@query("""with a as (select event_id, ts, event_id + 40 * ((event_id * 7919) % 101) arrived from events), r as (select *, row_number() over (order by arrived, event_id) n from a),
 x as (select event_id, ts, max(ts) over (order by n rows between unbounded preceding and 1 preceding) top from r) select event_id from x where ts < top - interval 1 hour""")
def stream_late_rows(spark, d):
    """Rows that come later than an hour when every event is held up by its own delay."""
    held_up = F.col("event_id") + 40 * ((F.col("event_id") * 7919) % 101)
    return streams.late_rows(scan(spark, d, "events", ["event_id", "ts"]), 3600, held_up)


@query("""with e as (select user_id, ts, event_type from events), w as (select user_id, s, event_type from e, range(7) x(k), lateral (select (cast(floor(epoch(ts) / 86400) as bigint) - k) * 86400 s))
 select user_id, s as start_s, count(*) events, count(distinct event_type) as "types" from w group by 1, 2""")
def stream_sliding_counts(spark, d):
    """Every sliding window by the second at which it starts."""
    return streams.closed_windows(spark, d, "sliding").select("user_id", F.unix_timestamp("start").alias("start_s"), "events", "types")


@query("""with l as (select *, case when epoch_us(ts) - epoch_us(lag(ts) over (partition by user_id order by ts)) < 21600000000 then 0 else 1 end n from events),
 s as (select *, sum(n) over (partition by user_id order by ts rows unbounded preceding) k from l)
 select user_id, min(epoch_us(ts))::bigint start_us, (max(epoch_us(ts)) + 21600000000)::bigint end_us, count(*) events, count(distinct event_type) as "types" from s group by user_id, k""")
def stream_session_counts(spark, d):
    """Every session window, by microseconds."""
    return streams.closed_windows(spark, d, "session").select("user_id", F.unix_micros("start").alias("start_us"), F.unix_micros("end").alias("end_us"), "events", "types")


@query()
def stream_contain(spark, d):
    family = w.kept(spark, d, "graphs-session", lambda: w.fixed(builders.session_graph(spark, d)))
    index, _ = w.family_index(spark, d, "session", family, hi=1.0)
    return streams.search_stream(spark, d, index)


for _name, _make, _sql in experiments.queries(LINES, ORDER_V, ORDER_E, SHAPES):
    QUERIES[_name] = _make
    if _sql:
        ORACLES[_name] = _sql


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return QUERIES["contain_layered"](spark, sf_dir)
