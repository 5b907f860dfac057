"""The registered queries of this subpackage; thin calls of the operators with production parameters."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from graphsieve.llm.ann import nearest
from graphsieve.llm.codec_op import round_trip_digest
from graphsieve.llm import quality
from graphsieve.llm.html_extract import extract_main_text
from graphsieve.llm.jaccard import jaccard_components
from graphsieve.llm.packing import pack_documents
from graphsieve.llm.secrets import secret_digest
from graphsieve.llm.suffix_dedup import dedup_digest
from graphsieve.llm.token_counts import attribute_tokens
from graphsieve.llm.util import table, tokenizer_file
from graphsieve.llm.vector_dedup import near_duplicates


def op1_token_attribution(spark: SparkSession, sf_dir: str) -> DataFrame:
    return attribute_tokens(table(spark, sf_dir, "documents"), tokenizer_file("byte_bpe_50k.json"))


def op4_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return round_trip_digest(table(spark, sf_dir, "documents"), tokenizer_file("byte_bpe_50k.json"))


def op5_line_chain_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return quality.score_documents(docs, quality.train(docs, table(spark, sf_dir, "labels")))


def op6_suffix_merge_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedup_digest(table(spark, sf_dir, "documents"))


def op7_window_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_documents(table(spark, sf_dir, "documents"), tokenizer_file("word_bpe_49k.json"))


def op2_boosted_dom_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract_main_text(table(spark, sf_dir, "pages"))


def op3_metric_range_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "embeddings"))


def op8_count_vector_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_components(table(spark, sf_dir, "documents"))


def op9_multiprobe_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearest(table(spark, sf_dir, "embeddings"))


def op10_secret_ownership(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_digest(table(spark, sf_dir, "documents"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_token_attribution, op2_boosted_dom_text, op3_metric_range_join, op4_byte_bpe, op5_line_chain_quality, op6_suffix_merge_dedup, op7_window_packing, op8_count_vector_join, op9_multiprobe_neighbours, op10_secret_ownership)}


#: Brute force over all pairs of a label, and reachability by recursion.
NEAR_VECTORS = """with recursive v as (select vec_id, label, cast(embedding as double[]) e from embeddings),
 l as (select a.vec_id a, b.vec_id b from v a join v b on a.label = b.label and a.vec_id <> b.vec_id where list_cosine_similarity(a.e, b.e) >= 0.98),
 r as (select vec_id id, vec_id c from v union select r.id, l.b from r join l on l.a = r.c)
 select id vec_id, (select count(*) from l where l.a = id) n_links, min(c) component_id, id = min(c) kept from r group by id"""


#: Every window of 100 bytes by its text; all but the first of equal windows cover bytes that go.
REPEATS = """with d as (select doc_id, encode(coalesce(text, '')) b, octet_length(encode(coalesce(text, ''))) n from documents),
 w as (select doc_id, s, array_slice(b, s + 1, s + 100) x from d, lateral (select unnest(range(n - 99)) s) where n >= 100),
 again as (select doc_id, s from w qualify row_number() over (partition by x order by doc_id, s) > 1),
 fresh as (select doc_id, s, case when s <= max(s) over (partition by doc_id order by s rows between unbounded preceding and 1 preceding) + 100 then 0 else 1 end f from again),
 island as (select doc_id, min(s) lo, max(s) + 100 hi from (select *, sum(f) over (partition by doc_id order by s rows unbounded preceding) k from fresh) group by doc_id, k),
 edge as (select doc_id, lo, hi, coalesce(lag(hi) over (partition by doc_id order by lo), 0) before from island),
 piece as (select doc_id, lo pos, array_slice(b, before + 1, lo) x from edge join d using (doc_id)
  union all select doc_id, n + 1, array_slice(b, coalesce(hi, 0) + 1, n) from d left join (select doc_id, max(hi) hi from island group by 1) using (doc_id)),
 kept as (select doc_id, string_agg(hex(x), '' order by pos) h from piece group by 1)
 select doc_id, n as n_bytes, coalesce(r, 0)::bigint n_removed, coalesce(k, 0) n_spans, sha256(unhex(h)) kept_sha256
 from d join kept using (doc_id) left join (select doc_id, sum(hi - lo) r, count(*) k from island group by 1) using (doc_id)"""

#: All pairs of documents that share a shingle, and reachability by recursion.
SHINGLES = r"""with recursive w as (select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') l from documents),
 g as (select distinct doc_id, array_to_string(l[i:i + 4], ' ') x from w, lateral (select unnest(range(1, greatest(len(l) - 3, 2))) i) where len(l) > 0),
 c as (select doc_id, count(*) n from g group by 1),
 p as (select a.doc_id a, b.doc_id b, count(*) k from g a join g b on a.x = b.x and a.doc_id <> b.doc_id group by 1, 2),
 l as (select a, b from p join c x on x.doc_id = a join c y on y.doc_id = b where 100 * k >= 75 * (x.n + y.n - k)),
 r as (select doc_id id, doc_id c from documents union select r.id, l.b from r join l on l.a = r.c)
 select id doc_id, coalesce(max(n), 0)::bigint n_shingles, min(c) component_id from r left join c on c.doc_id = id group by id"""

#: Matches by split texts; an owned token is live if one source has it.
SECRETS = r"""with d as (select doc_id, coalesce(source, chr(0)) o, translate(coalesce(text, ''), chr(1) || chr(2), chr(3) || chr(3)) t from documents),
 cut as (select doc_id, o, 0 k, regexp_replace(t, '((?:[pP][aA][sS][sS][wW][oO][rR][dD]|[pP][aA][sS][sS][wW][dD]|[sS][eE][cC][rR][eE][tT]|[tT][oO][kK][eE][nN]|[aA][pP][iI]_?[kK][eE][yY])["'']?\x20*[:=]\x20*["'']?)([A-Za-z0-9+/_.=-]+)', chr(1) || '\1' || chr(2) || '\2' || chr(1), 'g') m from d
  union all select doc_id, o, 1, regexp_replace(t, '(AKIA[A-Z0-9]+)', chr(1) || '\1' || chr(1), 'g') from d
  union all select doc_id, o, 2, regexp_replace(t, '([0-9a-f]+)', chr(1) || '\1' || chr(1), 'g') from d
  union all select doc_id, o, 3, regexp_replace(t, '([A-Za-z0-9+/_-]+)', chr(1) || '\1' || chr(1), 'g') from d),
 part as (select doc_id, o, k, unnest(p) s, generate_subscripts(p, 1) i from (select *, string_split(m, chr(1)) p from cut)),
 place as (select *, sum(length(replace(s, chr(2), ''))) over (partition by doc_id, k order by i rows unbounded preceding)::bigint stop from part),
 span as (select doc_id, o, k, stop - length(replace(s, chr(2), '')) as start, stop, case when k = 0 then split_part(s, chr(2), 2) else s end v from place where i % 2 = 0),
 good as (select * from span where case k when 0 then length(v) >= 6 when 1 then length(v) >= 20 when 2 then length(v) >= 24 else length(v) >= 20 and regexp_matches(v, '[A-Z]') and regexp_matches(v, '[a-z]') and regexp_matches(v, '[0-9]') end),
 held as (select *, count(distinct o) over (partition by v) <= 1 as live from good),
 said as (select *, (['assign', 'access', 'hex', 'owned'])[k + 1] || ':' || start || ':' || stop x from held),
 each as (select doc_id, count(*) filter (where k = 0) a, count(*) filter (where k = 1) b, count(*) filter (where k = 2) c, string_agg(x, ',' order by start, k) filter (where k < 3) base,
  string_agg(x, ',' order by start, k) filter (where k < 3 or live) every, count(*) filter (where live) l, count(*) filter (where not live) n from said group by 1)
 select d.doc_id, coalesce(a, 0) n_assign, coalesce(b, 0) n_access, coalesce(c, 0) n_hex, sha256(coalesce(base, '')) base_sha256, coalesce(every, '') spans, coalesce(l, 0) n_live, coalesce(n, 0) n_copied
 from d left join each on each.doc_id = d.doc_id"""


def oracle_sql() -> dict[str, str]:
    return {"op3_metric_range_join": NEAR_VECTORS, "op6_suffix_merge_dedup": REPEATS, "op8_count_vector_join": SHINGLES, "op10_secret_ownership": SECRETS}
