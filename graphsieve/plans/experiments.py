"""Experiments: the default database from mined patterns, sweeps of sizes, and the table of build costs.

A sweep builds each database anew, with its own features, cover and tries, and runs the methods on the same hosts, so
response, candidates, steps and build time move together.
"""

from __future__ import annotations

from collections.abc import Iterable

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsieve.functions.canon import from_code
from graphsieve.functions.kernel import Host, adjacency, contains
from graphsieve.functions.sequence import Rarity, encode, order
from graphsieve.model import Graphs
from graphsieve.operators import cover as covers
from graphsieve.operators import mine
from graphsieve.plans import index as ix
from graphsieve.plans import measures, search
from graphsieve.plans import workloads as w

METHODS = ("layered", "two_phase", "split_forest", "exclusion_filter")


def sample_ids(ids: DataFrame, fraction: float, salt: int = 0) -> DataFrame:
    """The same ids on every run: those whose salted hash lies in the first ``fraction``."""
    return ids.where(F.pmod(F.xxhash64("graph_id", F.lit(salt)), F.lit(1_000_000)) < int(fraction * 1_000_000))


def mined_pool(spark: SparkSession, sf_dir: str, name: str, family: Graphs, lo: float = 0.005, hi: float = 0.10, max_edges: int = 3) -> tuple[Graphs, DataFrame]:
    """Guests as the default database has them, frequent patterns of a share in ``[lo, hi]``, and the family packed as hosts."""

    def make():
        packed = w.cut(family.packed())
        return w.fixed(w.pattern_guests(spark, mine.edge_growth(packed, packed.count(), lo, hi, max_edges))), packed

    return w.kept(spark, sf_dir, f"pool-{name}-{lo}-{hi}-{max_edges}", make)


def with_mean_steps(features: DataFrame, hosts: DataFrame, rare: Rarity) -> DataFrame:
    """``features`` with ``mean_steps``, the mean label comparisons of a search for the feature over all hosts: the measured cost
    of the cover.  Features are few by their minimum support; equal hosts are searched once, and each batch of
    hosts sends one row per feature."""
    own = []
    for r in features.select("feature_id", "code").collect():  # bounded by the miner's max_codes
        g = from_code(r["code"])
        own.append((r["feature_id"], encode(g, order(g, rare))))
    plan = search.by_first_label(own, lambda x: x[1][0])

    def run(batches):
        for batch in batches:
            total, hosts_ = {f: 0 for f, _ in own}, 0
            for labels, adjacent, n in zip(batch.column(1).to_pylist(), adjacency(batch.column(2)), batch.column(3).to_pylist()):
                host, hosts_ = Host.of(labels, adjacent), hosts_ + n
                for label, each in plan:
                    if label not in host.by_label:  # one step
                        for f, _ in each:
                            total[f] += n
                        continue
                    for f, s in each:
                        before = host.steps
                        contains(s, host)
                        total[f] += n * (host.steps - before)
            yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.int64()), pa.array(list(total.values()), pa.int64()), pa.array([hosts_] * len(total), pa.int64())], names=["feature_id", "steps", "hosts"])

    each = search.counted(hosts).mapInArrow(run, "feature_id long, steps long, hosts long").groupBy("feature_id").agg((F.sum("steps") / F.sum("hosts")).alias("mean_steps"))
    return features.join(each, "feature_id")


def sweep(databases: Iterable[tuple[dict, Graphs]], hosts: DataFrame, methods: tuple = METHODS, min_support: float = 0.01) -> DataFrame | None:
    """A row for each database and method: totals over the hosts, features, and the milliseconds of the build."""
    out = None
    for labels, guests in databases:
        n, watch = guests.vertices.select("graph_id").distinct().count(), measures.Stopwatch()
        if not n:
            continue
        index = watch.time("build", lambda: ix.build(guests, *w.features_of(guests, min_support)))  # noqa: B023
        local = index.local()
        runs = {}
        for m in methods:
            method = watch.time(m, lambda: search.MAKERS[m](local))  # noqa: B023
            runs[m] = search.run_made(method, hosts, summed=True)
        made = F.create_map(*[F.lit(x) for m, ms in watch.rows[1:] for x in (m, ms)])
        row = measures.compare(runs).withColumns({"build_ms": F.lit(watch.rows[0][1]) + made[F.col("method")], "features": F.lit(len(index.codes)).cast("long"), "guests": F.lit(n), **{k: F.lit(v) for k, v in labels.items()}})
        out = row if out is None else out.unionByName(row)
    return out


def closed_only(features: DataFrame, max_size: int) -> DataFrame:
    """``(code, size, support)`` of the closed features; those at the size cap, of which it is not known, stay."""
    return features.join(mine.closed(features, max_size), "code").where(F.coalesce("closed", F.lit(True))).select("code", "size", "support")


def closed_features(packed: DataFrame, codes: set, n_graphs: int, min_support: float, max_size: int) -> tuple[dict[int, str], dict[int, set]]:
    """The codes, and the graphs that hold each, of those among ``codes`` that are frequent and closed in all graphs.  Where
    ``codes`` were mined on a sample it holds with a code all larger ones of the same graphs, so these are closed features of
    the whole."""
    held = w.cut(mine.holders(packed, codes))
    features = mine.support(held).where(F.col("support") >= max(1, min_support * n_graphs)).withColumn("size", F.size(F.split(F.split("code", r"\|")[0], ",")))
    names = {i: c for i, c in enumerate(sorted(r["code"] for r in closed_only(w.cut(features), max_size).select("code").collect()), 1)}  # bounded by the miner's max_codes
    own, lists = {c: i for i, c in names.items()}, {i: set() for i in names}
    found = held.toArrow()
    for c, g in zip(found["code"].to_pylist(), found["graph_id"].to_pylist()):
        if c in own:
            lists[own[c]].add(g)
    return names, lists


def build_table(guests: Graphs, min_support: float = 0.01, fraction: float = 0.2) -> list[tuple]:
    """``(kind, build_ms, order_ms, features, nodes)`` of the four indexes, mining included: prefix index, layered index, and
    the split forest with closed features mined on all guests or on a sample, whose features are counted, and tested to be closed, on
    all again.  Every index is built to what its search needs: tries with lists of graphs, each forest from its own features."""
    watch, size = measures.Stopwatch(), 3
    packed = watch.time("pack", lambda: w.cut(guests.packed()))
    n = packed.count()
    f, o = watch.time("mine", lambda: ix.number_features(*mine.induced(packed, n, min_support, size)))
    cover = watch.time("cover", lambda: w.cut(covers.solo(covers.greedy(o, covers.cost(f)), packed)))
    mined = {r["feature_id"]: r["code"] for r in f.select("feature_id", "code").collect()}  # bounded by the miner's max_codes
    used = {r["feature_id"] for r in cover.where("feature_id >= 0").select("feature_id").distinct().collect()}
    codes = {i: c for i, c in mined.items() if i in used}
    rare = watch.time("statistics", lambda: ix.rarity(guests))
    plain = watch.time("encode in id order", lambda: w.cut(ix.encode_guests(packed, cover, codes, rare, "id")))
    seqs = watch.time("encode", lambda: w.cut(ix.encode_guests(packed, cover, codes, rare)))
    ms = dict(watch.rows)
    order_ms = ms["statistics"] + max(0.0, ms["encode"] - ms["encode in id order"])
    index = ix.Index(f, o, cover, seqs, rare, codes, mined)
    local = watch.time("read", index.local)
    watch.time("prefix tries", lambda: search.two_phase(local))
    hosts = watch.time("decode", lambda: ix.guest_hosts(local))
    trie, _ = watch.time("layered", lambda: ix.layered_trie(local, hosts))
    whole = watch.time("closed", lambda: closed_features(packed, set(mined.values()), n, min_support, size))
    few = watch.time("sample", lambda: w.cut(packed.join(sample_ids(packed.select("graph_id"), fraction), "graph_id", "left_semi")))
    found = watch.time("mine a sample", lambda: {r["code"] for r in mine.induced(few, few.count(), min_support, size)[0].select("code").collect()})  # bounded as above
    part = watch.time("count again", lambda: closed_features(packed, found, n, min_support, size))
    guest_forest = watch.time("guest forest", lambda: search.forest(hosts, rare))
    forests = {name: watch.time(name, lambda: search.forest({i: from_code(c) for i, c in own.items()}, rare)) for name, (own, _) in (("forest", whole), ("sampled forest", part))}  # noqa: B023
    for name, (own, lists) in (("lists", whole), ("sampled lists", part)):
        watch.time(name, lambda: search.feature_masks(search.group_tests(guest_forest)[1], own, lists))  # noqa: B023
    ms, plain_nodes = dict(watch.rows), ix.trie_nodes(plain).count()
    assert plain_nodes  # ordering changes no graph, so both encodings exist
    nodes = lambda tries: sum(sum(1 for _ in t.walk()) for t, _ in tries)
    total = lambda *stages: sum(ms[x] for x in stages)
    shared, ends = total("pack", "mine", "cover", "statistics", "encode", "read"), total("pack", "statistics", "decode", "guest forest")
    return [
        ("shared_prefix", shared + ms["prefix tries"], order_ms, len(codes), ix.trie_nodes(seqs).count()),
        ("layered", shared + total("decode", "layered"), order_ms, len(codes), sum(1 for _ in trie.walk())),
        ("split_forest", ends + total("mine", "closed", "forest", "lists"), order_ms, len(whole[0]), nodes(forests["forest"]) + nodes(guest_forest)),
        ("split_forest_sampled", ends + total("sample", "mine a sample", "count again", "sampled forest", "sampled lists"), order_ms, len(part[0]), nodes(forests["sampled forest"]) + nodes(guest_forest)),
    ]


def speedup(runs: DataFrame, base: str) -> DataFrame:
    """``(method, speedup)``: milliseconds of the method ``base`` over those of each method."""
    own = runs.where(F.col("method") == base).select(F.col("ms").alias("base_ms"))
    return runs.join(own, how="cross").select("method", (F.col("base_ms") / F.col("ms")).alias("speedup"))  # one row on the right


# ---- covers of the nations of a region by market segments; SQL finds the picks and the best cover on its own ----
PICKS = """with recursive cell as (select n_regionkey region, c_nationkey g, c_mktsegment m, count(*) k from customer join nation on n_nationkey = c_nationkey where c_mktsegment is not null group by 1, 2, 3),
 mean as (select sum(k) / count(*) a from cell), seg as (select c_mktsegment m, count(*)::double c from customer where c_mktsegment is not null group by 1),
 num as (select region, m, row_number() over (order by region, m) f from (select distinct region, m from cell)),
 member as (select region, f, g, c from cell join num using (region, m) join seg using (m), mean where k >= a),
 sets as (select region, f, any_value(c) c, list(g order by g) gs from member group by 1, 2),
 step as (select 0 n, region, rule, list(distinct g) todo, null::struct(a double, b double, o bigint, gs bigint[], c double) best from member, (values ('average'), ('cost')) x(rule) group by region, rule
  union all select n, region, rule, [x for x in todo if not list_contains(best.gs, x)], best
  from (select step.n + 1 n, step.region, rule, todo, max({'a': case rule when 'average' then c * (r - 1) / r else c end, 'b': case rule when 'average' then 0 else r end::double, 'o': -f, 'gs': [x for x in gs if list_contains(todo, x)]::bigint[], 'c': c}) best
   from (select step.n, step.region, rule, todo, f, c, gs, len([x for x in gs if list_contains(todo, x)])::double r from step join sets on sets.region = step.region where len(todo) > 0) step where r > 0 group by step.n, step.region, rule, todo)),
 picked as (select region, rule, -best.o f, best.gs own, best.c c from step where n > 0)"""
BEST = """choice as (select region, 0::bigint done, []::bigint[] fs from (select distinct region from member)
  union all select c.region, m.g + 1, list_append(c.fs, m.f) from choice c join member m on m.region = c.region and m.g >= c.done
   where not exists (select 1 from member x where x.region = c.region and x.g >= c.done and x.g < m.g)),
 whole as (select * from choice c where not exists (select 1 from member x where x.region = c.region and x.g >= c.done)),
 best as (select region, max(total)::double optimum from (select w.region, fs, sum(s.c * greatest(len([x for x in fs if x = s.f]) - 1, 0)) total from whole w join sets s on s.region = w.region group by w.region, fs) group by region)"""


def segment_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``(region, feature_id, graph_id, cost)``: nations that have at least the mean number of customers in a segment of their
    region; a segment costs its customers."""
    from pyspark.sql import Window as W

    from graphsieve.sources.tables import scan

    people = scan(spark, sf_dir, "customer", ["c_nationkey", "c_mktsegment"]).where("c_mktsegment is not null")
    nation = scan(spark, sf_dir, "nation", ["n_nationkey", "n_regionkey"])
    cell = people.join(nation, F.col("c_nationkey") == F.col("n_nationkey")).groupBy(F.col("n_regionkey").alias("region"), F.col("c_nationkey").alias("g"), F.col("c_mktsegment").alias("m")).agg(F.count("*").alias("k"))
    mean = cell.agg((F.sum("k") / F.count("*")).alias("mean"))
    number = cell.select("region", "m").distinct().withColumn("feature_id", F.row_number().over(W.orderBy("region", "m")).cast("long"))  # a row per region and segment
    price = people.groupBy(F.col("c_mktsegment").alias("m")).agg(F.count("*").cast("double").alias("cost"))
    many = cell.join(mean, how="cross").where("k >= mean")  # one row
    return w.cut(many.join(number, ["region", "m"]).join(price, "m").select("region", "feature_id", F.col("g").cast("long").alias("graph_id"), "cost"))


def segment_covers(spark: SparkSession, sf_dir: str, gains: bool = False) -> tuple:
    """The covers by both rules and the sets; ``gains``: ``(region, gain)`` of the covers.  A segment of a region has its own
    number and nations lie in one region, so one cover holds those of all regions."""
    sets = segment_sets(spark, sf_dir)
    costs = sets.select("feature_id", "cost").distinct()
    found = [rule(sets.select("feature_id", "graph_id"), costs) for rule in (covers.greedy, covers.largest_first)]
    if gains:
        region = sets.select("feature_id", "region").distinct()
        found = [covers.gain(c, costs).join(region, "feature_id").groupBy("region").agg(F.sum("gain").alias("gain")) for c in found]
    return (*found, sets)


def segment_optima(sets: DataFrame) -> DataFrame:
    """``(region, optimum)``, a region's covers tried in one task."""

    def best(group: pa.Table) -> pa.Table:
        occurrences: dict = {}
        for f, g in zip(group["feature_id"].to_pylist(), group["graph_id"].to_pylist()):
            occurrences.setdefault(f, set()).add(g)
        cost = dict(zip(group["feature_id"].to_pylist(), group["cost"].to_pylist()))
        return pa.table({"region": group["region"].slice(0, 1).combine_chunks(), "optimum": pa.array([covers.optimum(occurrences, cost)], pa.float64())})

    return sets.groupBy("region").applyInArrow(best, f"region {dict(sets.dtypes)['region']}, optimum double")
