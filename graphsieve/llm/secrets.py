"""Secret scan with corpus-wide ownership frequency, in DataFrame functions only.

Base kinds, leftmost and non-overlapping for each kind: ``assign`` (a key word with a value of six or
more characters), ``access`` (access-key ids of twenty or more) and ``hex`` (runs of 24 or more).  The
fourth kind, ``owned``, is found by ownership: long mixed tokens are candidates, the hash of each
candidate's value is counted over distinct repositories and owners of the whole corpus, and a value
seen with at most ``max_owners`` owners and ``max_repos`` repositories is taken for a live credential of that
owner; a value copied more widely is an example and adds no span.  Base spans always stay; they are classed as
well (``n_live`` and ``n_copied``), so a caller can leave published examples alone.  Where one column names
both, a source ``owner/rest`` is a repository of ``owner``; a source without a slash is owner and repository.

Spans come from built-in functions: a replacement puts marker characters around every match, a split
at the marker gives text and matches in turn, and running sums of their lengths are the positions in
code points, first inside chunks of matches and then over the chunks, so that one text with very many matches
costs little more than its length.  Marker characters in the text are first replaced by another single character
that no pattern matches, so positions stay.  The corpus is scanned once: what is found is stored.

Null and empty texts have no spans; null owners count as one owner of their own; repeated rows give
equal rows; other columns are ignored.  Counting is in two steps, by value and owner and then by value,
so that a value in a third of all rows never meets in one task before it is reduced.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from graphsieve.llm.util import stored

#: The base patterns.
ASSIGN = r"""(?i)((?:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?)([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{16,}"
HEX = r"[0-9a-f]{24,}"
#: Candidates of kind ``owned``: long runs with a digit, a lower-case and an upper-case letter.
OWNED = r"(?<![A-Za-z0-9+/_-])(?=[a-z0-9+/_-]*[A-Z])(?=[A-Z0-9+/_-]*[a-z])(?=[A-Za-z+/_-]*[0-9])[A-Za-z0-9+/_-]{20,}"
KINDS = ("assign", "access", "hex", "owned")

_EDGE, _INNER, _SPARE = "\u0001", "\u0002", "\u0003"
_SPANS, _CHUNK = "array<struct<start:int,kind_no:int,stop:int,value:string>>", 64  # an even number: matches stay at odd places


def _spans(text: Column, pattern: str, kind: str, inner: bool = False) -> Column:
    """``array<struct<start, kind_no, stop, value>>`` of the matches; ``inner``: the pattern has two
    groups, the second holds the value and must have six characters."""
    put = f"{_EDGE}$1{_INNER}$2{_EDGE}" if inner else f"{_EDGE}$0{_EDGE}"
    marked = F.split(F.regexp_replace(text, F.lit(pattern), F.lit(put)), _EDGE, -1)
    extra = 1 if inner else 0  # the inner marker

    def in_chunk(pieces: Column) -> Column:  # odd entries (from 0) are matches; positions from the chunk's beginning
        return F.aggregate(
            pieces,
            F.struct(F.lit(0).alias("at"), F.lit(0).alias("n"), F.array().cast(_SPANS).alias("out")),
            lambda acc, s: F.struct(
                (acc.at + F.length(s) - F.when(acc.n % 2 == 1, extra).otherwise(0)).alias("at"),
                (acc.n + 1).alias("n"),
                F.when(
                    acc.n % 2 == 1,
                    F.concat(
                        acc.out,
                        F.array(
                            F.struct(
                                acc.at.alias("start"), F.lit(KINDS.index(kind)).alias("kind_no"), (acc.at + F.length(s) - extra).alias("stop"), (F.substring_index(s, _INNER, -1) if inner else s).alias("value")
                            )
                        ),
                    ),
                )
                .otherwise(acc.out)
                .alias("out"),
            ),
        )

    chunks = F.transform(F.sequence(F.lit(0), F.floor((F.size(marked) - 1) / _CHUNK).cast("int")), lambda c: in_chunk(F.slice(marked, c * _CHUNK + 1, _CHUNK)))
    placed = F.aggregate(
        chunks,
        F.struct(F.lit(0).alias("at"), F.array().cast(f"array<struct<at:int,out:{_SPANS}>>").alias("out")),
        lambda acc, c: F.struct((acc.at + c.at).alias("at"), F.concat(acc.out, F.array(F.struct(acc.at.alias("at"), c.out.alias("out")))).alias("out")),
        lambda acc: acc.out,
    )
    walk = F.flatten(
        F.transform(placed, lambda p: F.transform(p.out, lambda x: F.struct((x.start + p.at).alias("start"), x.kind_no.alias("kind_no"), (x.stop + p.at).alias("stop"), x.value.alias("value"))))
    )
    found = F.filter(walk, lambda x: F.length(x.value) >= 6) if inner else walk
    return F.when(F.rlike(text, F.lit(pattern)), found).otherwise(F.array().cast(_SPANS))


def _text(spans: Column) -> Column:
    kind = F.array(*map(F.lit, KINDS))
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", kind[x.kind_no], x.start.cast("string"), x.stop.cast("string"))), ",")


def find_candidates(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """Adds ``base`` and ``maybe`` (arrays of spans with their values) to the rows."""
    own = docs.withColumn("_clean", F.translate(F.coalesce(F.col(text_col), F.lit("")), _EDGE + _INNER, _SPARE + _SPARE))
    t = F.col("_clean")
    base = F.array_sort(F.concat(_spans(t, ASSIGN, "assign", True), _spans(t, ACCESS, "access"), _spans(t, HEX, "hex")))
    return own.withColumn("base", base).withColumn("maybe", _spans(t, OWNED, "owned")).drop("_clean")


def ownership(candidates: DataFrame, repo: str, owner: str) -> DataFrame:
    """``(value_hash, n_repos, n_owners)`` over the corpus, from rows ``(value_hash, repo, owner)``."""
    pairs = candidates.groupBy("value_hash", F.coalesce(F.col(repo).cast("string"), F.lit("\u0000")).alias("_r"), F.coalesce(F.col(owner).cast("string"), F.lit("\u0000")).alias("_o")).agg(F.count("*").alias("_n"))
    return pairs.groupBy("value_hash").agg(F.count_distinct("_r").alias("n_repos"), F.count_distinct("_o").alias("n_owners"))


def owners_of(docs: DataFrame, repo_col: str, owner_col: str) -> tuple[Column, Column]:
    """Repository and owner of a row; one column that names both is split at its first slash."""
    repo, owner = F.col(repo_col).cast("string"), F.col(owner_col).cast("string")
    return repo, F.substring_index(owner, "/", 1) if repo_col == owner_col else owner


def live(counted: DataFrame, max_owners: int, max_repos: int) -> Column:
    return (counted["n_owners"] <= max_owners) & (counted["n_repos"] <= max_repos)


def scan_secrets(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", repo_col: str = "source", owner_col: str = "source", max_owners: int = 1, max_repos: int = 3) -> DataFrame:
    """``(id, text_hash, base, added, n_live, n_copied)`` for each row; ``base`` and ``added`` are arrays of spans
    ``(start, kind_no, stop, value)`` in order."""
    repo, owner = owners_of(docs, repo_col, owner_col)
    rows = docs.select(F.col(id_col).alias("_id"), F.xxhash64(F.coalesce(F.col(text_col), F.lit(""))).alias("_h"), F.col(text_col).alias("_text"), repo.alias("_repo"), owner.alias("_owner"))
    found = stored(find_candidates(rows, "_text").select("_id", "_h", "_repo", "_owner", "base", "maybe"))
    every = F.concat(F.col("base"), F.col("maybe"))
    spans = found.where(F.size(every) > 0).select("_id", "_h", "_repo", "_owner", F.explode(every).alias("x"))
    spans = spans.withColumn("value_hash", F.xxhash64(F.col("x.value"), F.length("x.value")))
    counted = ownership(spans, "_repo", "_owner")
    classed = spans.join(counted.select("value_hash", live(counted, max_owners, max_repos).alias("live")), "value_hash")
    per_doc = classed.groupBy("_id", "_h").agg(
        F.collect_set(F.when(F.col("live") & (F.col("x.kind_no") == KINDS.index("owned")), F.col("x"))).alias("added"),
        F.count_distinct(F.when(F.col("live"), F.col("x"))).alias("n_live"),
        F.count_distinct(F.when(~F.col("live"), F.col("x"))).alias("n_copied"),
    )
    base = found.select("_id", "_h", "base")
    empty = F.array().cast(_SPANS)
    joined = base.withColumnRenamed("_id", "_bid").withColumnRenamed("_h", "_bh").join(per_doc, F.col("_bid").eqNullSafe(F.col("_id")) & (F.col("_bh") == F.col("_h")), "left")
    return joined.select(
        F.col("_bid").alias(id_col), F.col("_bh").alias("text_hash"), "base", F.array_sort(F.coalesce(F.col("added"), empty)).alias("added"), F.coalesce("n_live", F.lit(0)).alias("n_live"), F.coalesce("n_copied", F.lit(0)).alias("n_copied")
    )


def secret_digest(docs: DataFrame) -> DataFrame:
    """Counts, hash of the base spans and all spans of every document."""
    got = scan_secrets(docs)
    count = lambda k: F.size(F.filter("base", lambda x: x.kind_no == KINDS.index(k))).cast("long")
    return got.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        count("assign").alias("n_assign"),
        count("access").alias("n_access"),
        count("hex").alias("n_hex"),
        F.sha2(_text(F.col("base")), 256).alias("base_sha256"),
        _text(F.array_sort(F.concat("base", "added"))).alias("spans"),
        F.col("n_live").cast("long").alias("n_live"),
        F.col("n_copied").cast("long").alias("n_copied"),
    )


def redact(docs: DataFrame, mark: str = "[SECRET]", max_owners: int = 1, max_repos: int = 3, repo_col: str = "source", owner_col: str = "source") -> DataFrame:
    """``docs`` with every base span and every added span replaced by ``mark``; overlapping spans become one.
    Columns stay as they are, ``n_chars`` follows the new text."""
    repo, owner = owners_of(docs, repo_col, owner_col)
    named = docs.select("*", F.xxhash64(F.coalesce(F.col("text"), F.lit(""))).alias("_h"), repo.alias("_repo"), owner.alias("_owner"))
    found = stored(find_candidates(named))
    plain = found.where((F.size("base") == 0) & (F.size("maybe") == 0)).select(*docs.columns)
    held = found.where((F.size("base") > 0) | (F.size("maybe") > 0))
    # counted as in scan_secrets: over the values of all kinds
    each = held.select(F.col("doc_id").alias("_d"), F.col("_h").alias("_dh"), "_repo", "_owner", F.explode(F.concat("base", "maybe")).alias("x")).withColumn("value_hash", F.xxhash64(F.col("x.value"), F.length("x.value")))
    counted = ownership(each, "_repo", "_owner")
    owned = each.where(F.col("x.kind_no") == KINDS.index("owned")).join(counted.where(live(counted, max_owners, max_repos)).select("value_hash"), "value_hash", "left_semi")
    gone = each.where(F.col("x.kind_no") < KINDS.index("owned")).unionByName(owned).select("_d", "_dh", "x.start", "x.stop").distinct()
    ordered = Window.partitionBy("_d", "_dh").orderBy("start", "stop")
    upto = F.max("stop").over(ordered.rowsBetween(Window.unboundedPreceding, -1))
    islands = gone.withColumn("fresh", F.when(F.col("start") < upto, 0).otherwise(1)).withColumn("island", F.sum("fresh").over(ordered.rowsBetween(Window.unboundedPreceding, 0)))
    islands = islands.groupBy("_d", "_dh", "island").agg(F.min("start").alias("start"), F.max("stop").alias("stop"))
    cuts = islands.groupBy("_d", "_dh").agg(F.array_sort(F.collect_list(F.struct("start", "stop"))).alias("_cuts"))
    both = held.join(cuts, F.col("doc_id").eqNullSafe(F.col("_d")) & (F.col("_h") == F.col("_dh")), "left")
    # characters as an array, for a substring is found by walking the text from its beginning
    both = both.withColumn("_chars", F.regexp_extract_all("text", F.lit("(?s)."), F.lit(0)))
    n = F.size("_cuts")

    def between(i: Column) -> Column:
        lo = F.when(i == 0, 0).otherwise(F.get("_cuts", i - 1).stop)
        hi = F.when(i == n, F.size("_chars")).otherwise(F.get("_cuts", i).start)
        return F.array_join(F.slice("_chars", lo + 1, hi - lo), "")

    rest = F.array_join(F.transform(F.sequence(F.lit(0), n), between), mark)
    done = both.withColumn("text", F.when(F.col("_cuts").isNull(), F.col("text")).otherwise(rest))
    if "n_chars" in docs.columns:
        done = done.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType))
    return plain.unionByName(done.select(*docs.columns))
