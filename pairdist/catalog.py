"""Registry of the queries on edit distance and of their DuckDB equivalents."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from pairdist.functions import columns, sqlapi
from pairdist.operators import methods, pairs as P, search, strings as S, tiling
from pairdist.plans import cost, experiments as X, planner
from pairdist.sources import chunks, tables
from pairdist.streaming import patterns

Query = Callable[[SparkSession, str], DataFrame]
_queries: dict[str, Query] = {}
_sql: dict[str, str] = {}


def _add(name: str, run: Query, sql: str | None = None) -> None:
    _queries[name] = run
    if sql is not None:
        _sql[name] = sql


def queries() -> dict[str, Query]:
    return dict(_queries)


def oracle_sql() -> dict[str, str]:
    return dict(_sql)


def flagship(spark: SparkSession, directory: str) -> DataFrame:
    return search.histogram(methods.prefix_pairs(X.words(spark, directory, 10), 1))


# Inputs -----------------------------------------------------------------------------------------------------------

T = tables.table
ALPHA = "unnest(regexp_extract_all(lower({}), '[a-z]+'))"
ENGLISH = "txt AS (SELECT string_agg(text, chr(10) ORDER BY doc_id) AS t FROM documents WHERE lang = 'en')"


def parts(spark: SparkSession, d: str) -> DataFrame:
    return S.distinct_strings(T(spark, d, "part", ["p_name"]), "p_name", tokenizer="value")


def english(spark: SparkSession, d: str) -> DataFrame:
    return tables.where_lang(T(spark, d, "documents", ["doc_id", "text", "lang"]), "en")


def benchmark_words(spark: SparkSession, d: str) -> DataFrame:
    return S.distinct_strings(T(spark, d, "benchmark", ["text"]))


def customers(spark: SparkSession, d: str) -> DataFrame:
    first = T(spark, d, "customer", ["c_custkey", "c_name"]).where("c_custkey <= 200")
    return S.distinct_strings(first, "c_name", tokenizer="value")


def all_customers(spark: SparkSession, d: str) -> DataFrame:
    return S.distinct_strings(T(spark, d, "customer", ["c_name"]), "c_name", tokenizer="value")


def short_documents(spark: SparkSession, d: str) -> DataFrame:
    found = S.distinct_strings(T(spark, d, "documents", ["doc_id", "text"]), scope="doc_id")
    few = found.groupBy("scope").agg(F.count(F.lit(1)).alias("n")).where("n <= 40").select("scope")
    return found.join(few, "scope", "left_semi")


PARTS = "strs AS (SELECT DISTINCT p_name AS s FROM part)"
BENCHMARK = f"strs AS (SELECT DISTINCT {ALPHA.format('text')} AS s FROM benchmark)"
CUSTOMERS = "strs AS (SELECT DISTINCT c_name AS s FROM customer WHERE c_custkey <= 200)"
PAIRS = "pairs AS (SELECT a.s, b.s AS t, CAST(levenshtein(a.s, b.s) AS INTEGER) AS distance FROM strs a JOIN strs b ON a.s < b.s)"
BOTH = "both_ways AS (SELECT s, t, distance FROM pairs UNION ALL SELECT t, s, distance FROM pairs)"
HISTOGRAM = "SELECT distance, count(*) AS n FROM pairs GROUP BY distance"


def _words_sql(kb: int) -> str:
    return f"{ENGLISH}, strs AS (SELECT DISTINCT {ALPHA.format(f'left(t, {kb * 1000})')} AS s FROM txt)"


def _with(*parts: str, then: str) -> str:
    return f"WITH {', '.join(parts)} {then}"


def _plain(df: DataFrame, *names: str) -> DataFrame:
    return df.select(*(names or ("s", "t", "distance")))


# Single pairs -----------------------------------------------------------------------------------------------------

_LITERALS = "VALUES " + ", ".join(f"('{s}', '{t}')" for s, t in X.EXAMPLES)
_FIRST, _SECOND = "[a-z]+", "[a-z]+[^a-z]+([a-z]+)"
_OPENINGS = f"openings AS (SELECT DISTINCT coalesce(regexp_extract(lower(text), '{_FIRST}'), '') AS s, coalesce(regexp_extract(lower(text), '{_SECOND}', 1), '') AS t FROM documents)"


def openings(spark: SparkSession, d: str) -> DataFrame:
    """(s, t): the first two words of every document, each pair once; empty where there is none."""
    text = F.lower("text")
    word = lambda pattern, group: F.coalesce(F.regexp_extract(text, pattern, group), F.lit(""))
    return T(spark, d, "documents", ["text"]).select(word(_FIRST, 0).alias("s"), word(_SECOND, 1).alias("t")).distinct()


_add(
    "edit_distance_literals",
    lambda spark, d: openings(spark, d).select("s", "t", columns.distance(F.col("s"), F.col("t")).alias("distance"), sqlapi.memo_distance_udf("s", "t").alias("by_memo"), columns.dp_distance(F.col("s"), F.col("t")).alias("by_fold")),
    _with(_OPENINGS, then="SELECT s, t, CAST(levenshtein(s, t) AS INTEGER) AS distance, CAST(levenshtein(s, t) AS INTEGER) AS by_memo, CAST(levenshtein(s, t) AS INTEGER) AS by_fold FROM openings"),
)


def _fig1(spark: SparkSession, d: str) -> DataFrame:
    """The table of each language's least and greatest first word of a document."""
    first = T(spark, d, "documents", ["text", "lang"]).select("lang", F.regexp_extract(F.lower("text"), _FIRST, 0).alias("word")).where("word <> ''")
    pairs = first.groupBy("lang").agg(F.min("word").alias("s"), F.max("word").alias("t"))
    return pairs.lateralJoin(sqlapi.EditCells(F.col("s").outer(), F.col("t").outer())).select("lang", "i", "j", "s_prefix", "t_prefix", "distance")


_add(
    "distance_table_fig1",
    _fig1,
    _with(
        f"words AS (SELECT lang, min(word) AS s, max(word) AS t FROM (SELECT lang, regexp_extract(lower(text), '{_FIRST}') AS word FROM documents) WHERE word <> '' GROUP BY lang)",
        "one AS (SELECT lang, s, t, unnest(range(1, length(s) + 1)) AS i FROM words)",
        "cells AS (SELECT *, unnest(range(1, length(t) + 1)) AS j FROM one)",
        then="SELECT lang, CAST(i AS INTEGER) AS i, CAST(j AS INTEGER) AS j, left(s, i) AS s_prefix, left(t, j) AS t_prefix, CAST(levenshtein(left(s, i), left(t, j)) AS INTEGER) AS distance FROM cells",
    ),
)
_add(
    "prefix_key_examples",
    lambda spark, d: openings(spark, d).withColumn("p", F.explode(F.array(*map(F.lit, (1, 2, 3, 4))))).select("s", "t", "p", F.expr("substring(s, 1, p)").alias("s_prefix"), F.expr("substring(t, 1, p)").alias("t_prefix")),
    _with(_OPENINGS, then="SELECT s, t, CAST(p AS INTEGER) AS p, left(s, p) AS s_prefix, left(t, p) AS t_prefix FROM openings, range(1, 5) r(p)"),
)


def _fresh(spark: SparkSession, d: str) -> DataFrame:
    names = S.distinct_strings(T(spark, d, "nation", ["n_name"]), "n_name", tokenizer="value")
    counted = methods.sequential_pairs(names, stats=True)
    return counted.agg(*[F.sum(c).cast("bigint").alias(c) for c in ("pairs", "calls", "hits", "base", "misses")])


_add(
    "fresh_memo_counters",
    _fresh,
    "WITH strs AS (SELECT DISTINCT n_name AS s FROM nation), p AS (SELECT length(a.s) AS m, length(b.s) AS n FROM strs a JOIN strs b ON a.s < b.s) SELECT count(*) AS pairs, CAST(sum(3 * m * n + 1) AS BIGINT) AS calls, CAST(sum(2 * (m - 1) * (n - 1)) AS BIGINT) AS hits, CAST(sum(2 * (m + n) - 1) AS BIGINT) AS base, CAST(sum(m * n) AS BIGINT) AS misses FROM p",
)

# String sets ------------------------------------------------------------------------------------------------------

_add("distinct_words_10kb", lambda spark, d: X.words(spark, d, 10).select("s"), _with(_words_sql(10), then="SELECT s FROM strs"))
_STATS = "count(*) AS strings, avg(length(s)) AS mean_length, CAST(count(*) * (count(*) - 1) // 2 AS BIGINT) AS pairs, CAST((sum(length(s)) * sum(length(s)) - sum(length(s) * length(s))) // 2 AS BIGINT) AS full_cells"
_CHUNKS = "pieces AS (SELECT c AS scope, substr(t, c * 10000 + 1, 10000) AS piece FROM txt, range(0, (SELECT (length(t) + 9999) // 10000 FROM txt)) r(c))"
_CHUNK_WORDS = f"strs AS (SELECT DISTINCT scope, {ALPHA.format('piece')} AS s FROM pieces)"
_add("chunk_word_stats", lambda spark, d: cost.string_stats(X.chunk_strings(spark, d, 10)), _with(ENGLISH, _CHUNKS, _CHUNK_WORDS, then=f"SELECT scope, {_STATS} FROM strs GROUP BY scope"))
_add(
    "whole_document_chunks",
    lambda spark, d: chunks.assign_chunks(english(spark, d), 100).groupBy("chunk_id").agg(F.count(F.lit(1)).cast("bigint").alias("documents")),
    "WITH o AS (SELECT coalesce(sum(length(text) + 1) OVER (ORDER BY doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS o FROM documents WHERE lang = 'en') SELECT CAST(o // 100000 AS BIGINT) AS chunk_id, count(*) AS documents FROM o GROUP BY 1",
)


def _by_size(spark: SparkSession, d: str) -> DataFrame:
    out = None
    for kb in X.SIZES:
        one = cost.string_stats(X.words(spark, d, kb)).select(F.lit(kb).alias("kb"), "strings", "pairs", "full_cells")
        out = one if out is None else out.unionByName(one)
    return out


_SIZES_SQL = _with(ENGLISH, f"strs AS (SELECT DISTINCT CAST(k AS INTEGER) AS kb, {ALPHA.format('left(t, CAST(k AS INTEGER) * 1000)')} AS s FROM txt, range(10, 101, 10) r(k))", then=f"SELECT kb, {{}} FROM (SELECT kb, {_STATS} FROM strs GROUP BY kb)")
_add("pair_count_by_size", lambda spark, d: _by_size(spark, d).select("kb", "strings", "pairs"), _SIZES_SQL.format("strings, pairs"))
_add("full_cells_by_size", lambda spark, d: _by_size(spark, d).select("kb", "full_cells"), _SIZES_SQL.format("full_cells"))

# Methods ----------------------------------------------------------------------------------------------------------

_ALL = _with(PARTS, PAIRS, then="SELECT s, t, distance FROM pairs")
_add("pairs_sequential_part", lambda spark, d: _plain(methods.sequential_pairs(parts(spark, d))), _ALL)
_add("pairs_native_part", lambda spark, d: _plain(methods.native_pairs(parts(spark, d))), _ALL)
_add("pairs_tiled_part", lambda spark, d: _plain(tiling.tiled_pairs(parts(spark, d), blocks=4)), _ALL)
_RANKS = "r AS (SELECT s, row_number() OVER (ORDER BY s) - 1 AS i, count(*) OVER () AS n FROM strs)"
_INDEXED = "SELECT a.s, b.s AS t, CAST(levenshtein(a.s, b.s) AS INTEGER) AS distance, (a.i * (2 * a.n - a.i - 1)) // 2 + b.i - a.i AS k FROM r a JOIN r b ON a.i < b.i"
for _r in (1, 2, 4):
    _add(
        f"pairs_round_robin_part_r{_r}",
        lambda spark, d, r=_r: _plain(methods.round_robin_pairs(parts(spark, d), r, 2), "s", "t", "group_id", "distance"),
        _with(PARTS, _RANKS, f"x AS ({_INDEXED})", then=f"SELECT s, t, CAST(k % {_r} AS INTEGER) AS group_id, distance FROM x"),
    )
for _name, _p in (("p1", 1), ("p2", 2), ("p3", 3), ("p4", 4), ("empty_p0", 0), ("pmax", 100)):
    _add(
        f"pairs_prefix_part_{_name}" if _name[1:].isdigit() else f"pairs_prefix_{_name}",
        lambda spark, d, p=_p: _plain(methods.prefix_pairs(parts(spark, d), p, 4, 2), "s", "t", "s_prefix", "t_prefix", "distance"),
        _with(PARTS, PAIRS, then=f"SELECT s, t, left(s, {_p}) AS s_prefix, left(t, {_p}) AS t_prefix, distance FROM pairs"),
    )
_add(
    "pairs_prefix_benchmark_p2",
    lambda spark, d: search.histogram(methods.prefix_pairs(benchmark_words(spark, d), 2), "s_prefix", "t_prefix"),
    _with(BENCHMARK, PAIRS, then="SELECT left(s, 2) AS s_prefix, left(t, 2) AS t_prefix, distance, count(*) AS n FROM pairs GROUP BY ALL"),
)
_add("pairs_native_10kb_hist", lambda spark, d: search.histogram(methods.native_pairs(X.words(spark, d, 10))), _with(_words_sql(10), PAIRS, then=HISTOGRAM))
_add("pairs_tiled_10kb_hist", lambda spark, d: tiling.tiled_pairs(X.words(spark, d, 10), blocks=4, sink="histogram").select("distance", "n"), _with(_words_sql(10), PAIRS, then=HISTOGRAM))
_add("pairs_prefix_10kb_hist", lambda spark, d: search.histogram(methods.prefix_pairs(X.words(spark, d, 10), 1)), _with(_words_sql(10), PAIRS, then=HISTOGRAM))
_SCOPED = f"toks AS (SELECT DISTINCT doc_id AS scope, {ALPHA.format('text')} AS s FROM documents), strs AS (SELECT * FROM toks WHERE scope IN (SELECT scope FROM toks GROUP BY scope HAVING count(*) <= 40))"
_add(
    "pairs_prefix_scoped",
    lambda spark, d: methods.prefix_pairs(short_documents(spark, d), 1).select("scope", "s", "t", "distance"),
    _with(_SCOPED, then="SELECT a.scope, a.s, b.s AS t, CAST(levenshtein(a.s, b.s) AS INTEGER) AS distance FROM strs a JOIN strs b ON a.scope = b.scope AND a.s < b.s"),
)
_add("pairs_prefix_all_scopes_hist", lambda spark, d: methods.prefix_histogram(S.distinct_strings(T(spark, d, "documents", ["doc_id", "text"]), scope="doc_id"), 1).select("scope", "distance", "n"))
_FULL = _with(ENGLISH, _CHUNKS, _CHUNK_WORDS, then="SELECT a.scope, CAST(levenshtein(a.s, b.s) AS INTEGER) AS distance, count(*) AS n FROM strs a JOIN strs b ON a.scope = b.scope AND a.s < b.s WHERE a.scope < 3 GROUP BY ALL")
for _m in ("tiled", "native"):
    _add(f"full_text_{_m}_chunks_hist", lambda spark, d, m=_m: search.histogram(X.full_text(spark, d, m, 10, most=3), "scope"), _FULL)
_add("full_text_chunks_hist", lambda spark, d: search.histogram(X.full_text(spark, d, "prefix", 10, most=3), "scope"), _FULL)
for _m in ("tiled", "prefix", "native"):
    _add(f"full_text_{_m}_all_chunks_hist", lambda spark, d, m=_m: X.full_text_histogram(spark, d, m, 10).select("scope", "distance", "n"))
_add(
    "pairs_adaptive_customer_names",
    lambda spark, d: methods.adaptive_histogram(all_customers(spark, d), planner.prefix_blocks(all_customers(spark, d), 150)).select("distance", "n"),
    _with("strs AS (SELECT DISTINCT c_name AS s FROM customer)", PAIRS, then=HISTOGRAM),
)
_add("pairs_adaptive_part", lambda spark, d: _plain(methods.adaptive_pairs(parts(spark, d), planner.prefix_blocks(parts(spark, d), 5), 4)), _ALL)


def _balance(spark: SparkSession, d: str) -> DataFrame:
    groups = cost.block_profile(planner.prefix_blocks(all_customers(spark, d), 150))
    return groups.select("pairs", (F.col("largest_group") <= 0.2 * F.col("pairs")).alias("balanced"))


_add("adaptive_balance_customer_names", _balance, "SELECT CAST(count(*) * (count(*) - 1) // 2 AS BIGINT) AS pairs, true AS balanced FROM (SELECT DISTINCT c_name FROM customer)")
_add("pairs_soundex_part", lambda spark, d: _plain(methods.soundex_pairs(parts(spark, d), 4)), _ALL)
for _p in (1, 2, 3):
    _add(
        f"reducer_sweep_p{_p}",
        lambda spark, d, p=_p: X.sweep_results(benchmark_words(spark, d), "reducers", (1, 2, 4), p),
        _with(BENCHMARK, PAIRS, then=f"SELECT count(*) AS pairs, count(DISTINCT (left(s, {_p}), left(t, {_p}))) AS groups, CAST(sum(distance) AS BIGINT) AS total, CAST(r AS INTEGER) AS reducers FROM pairs, (VALUES (1), (2), (4)) v(r) GROUP BY r"),
    )
_add(
    "mapper_sweep",
    lambda spark, d: X.sweep_results(benchmark_words(spark, d), "mappers", (2, 4, 8), 1),
    _with(BENCHMARK, PAIRS, then="SELECT count(*) AS pairs, count(DISTINCT (left(s, 1), left(t, 1))) AS groups, CAST(sum(distance) AS BIGINT) AS total, CAST(r AS INTEGER) AS mappers FROM pairs, (VALUES (2), (4), (8)) v(r) GROUP BY r"),
)
_add("method_mismatches", lambda spark, d: cost.mismatches(methods.prefix_pairs(parts(spark, d), 2), methods.native_pairs(parts(spark, d))), "SELECT CAST(0 AS BIGINT) AS mismatches")
_add(
    "one_prefix_group",
    lambda spark, d: P.group(benchmark_words(spark, d), "th", "wh").withColumn("distance", F.levenshtein("s", "t")).select("s", "t", "distance"),
    _with(BENCHMARK, PAIRS, then="SELECT s, t, distance FROM pairs WHERE starts_with(s, 'th') AND starts_with(t, 'wh')"),
)
_add("pair_index", lambda spark, d: P.indexed_pairs(parts(spark, d)).select("s", "t", "pair_index"), _with(PARTS, _RANKS, f"x AS ({_INDEXED})", then="SELECT s, t, CAST(k AS BIGINT) AS pair_index FROM x"))

# Measures ---------------------------------------------------------------------------------------------------------

_PREFIXES = "pre AS (SELECT s, unnest(list_transform(range(1, length(s) + 1), lambda k: left(s, k))) AS u FROM strs)"
for _p in (0, 1, 2, 3, 4):
    _add(
        f"memo_cells_part_p{_p}",
        lambda spark, d, p=_p: cost.memo_cells(parts(spark, d), prefix_length=p).select("memo_cells"),
        _with(PARTS, _PREFIXES, then=f"SELECT count(DISTINCT (left(a.s, {_p}), left(b.s, {_p}), a.u, b.u)) AS memo_cells FROM pre a JOIN pre b ON a.s < b.s"),
    )
for _r in (1, 2, 4):
    _sql_r = _with(PARTS, _RANKS, _PREFIXES, f"x AS ({_INDEXED})", then=f"SELECT count(DISTINCT (k % {_r}, a.u, b.u)) AS memo_cells FROM x JOIN pre a ON a.s = x.s JOIN pre b ON b.s = x.t")
    _add(f"memo_cells_part_r{_r}", lambda spark, d, r=_r: cost.memo_cells(parts(spark, d), num_reducers=r), _sql_r)
    _add(f"memo_misses_part_r{_r}", lambda spark, d, r=_r: methods.round_robin_pairs(parts(spark, d), r, stats=True).agg(F.sum("misses").cast("bigint").alias("memo_cells")), _sql_r)
_add(
    "memo_misses_part_p1",
    lambda spark, d: methods.prefix_pairs(parts(spark, d), 1, stats=True).agg(F.sum("misses").cast("bigint").alias("memo_cells")),
    _sql["memo_cells_part_p1"],
)
_NODES = "nodes AS (SELECT left(s, {p}) AS block, u, min(s) AS low, max(s) AS high FROM pre GROUP BY ALL), sizes AS (SELECT block, count(*) AS n FROM nodes GROUP BY block)"
_CLOSED = "SELECT CAST((SELECT (sum(n) * sum(n) - sum(n * n)) // 2 FROM sizes) + (SELECT count(*) FROM nodes a JOIN nodes b ON a.block = b.block AND a.low < b.high) AS BIGINT) AS memo_cells"
for _p in (1, 2, 3, 4):
    _add(f"memo_cells_10kb_closed_p{_p}", lambda spark, d, p=_p: cost.memo_cells_closed(X.words(spark, d, 10), p).select("memo_cells"), _with(_words_sql(10), _PREFIXES, _NODES.format(p=_p), then=_CLOSED))
for _p in (1, 2, 3):
    _add(
        f"group_profile_p{_p}",
        lambda spark, d, p=_p: cost.group_profile(X.words(spark, d, 10), p).select("groups", "pairs", "largest_group", "largest_share"),
        _with(_words_sql(10), f"g AS (SELECT count(*) AS n FROM strs a JOIN strs b ON a.s < b.s GROUP BY left(a.s, {_p}), left(b.s, {_p}))", then="SELECT count(*) AS groups, CAST(sum(n) AS BIGINT) AS pairs, max(n) AS largest_group, max(n) / sum(n) AS largest_share FROM g"),
    )
_add(
    "reuse_ratio_table",
    lambda spark, d: cost.reuse_ratio(parts(spark, d)).select("prefix_length", "memo_cells", "full_cells", F.round("reuse", 9).alias("reuse")),
    _with(
        PARTS,
        _PREFIXES,
        "c AS (SELECT CAST(p AS INTEGER) AS prefix_length, count(DISTINCT (left(a.s, CAST(p AS INTEGER)), left(b.s, CAST(p AS INTEGER)), a.u, b.u)) AS memo_cells FROM pre a JOIN pre b ON a.s < b.s, range(0, 5) r(p) GROUP BY p)",
        then="SELECT prefix_length, memo_cells, f AS full_cells, round(1 - memo_cells / f, 9) AS reuse FROM c, (SELECT CAST(sum(length(a.s) * length(b.s)) AS BIGINT) AS f FROM strs a JOIN strs b ON a.s < b.s)",
    ),
)


def _trie_nodes(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("scope", F.substring("s", 1, 1)).orderBy("s")
    rows = X.words(spark, d, 10).withColumn("before", F.lag("s").over(w))
    shared = F.expr("size(filter(sequence(1, length(s)), k -> left(s, k) = left(before, k)))")
    return rows.agg(F.sum(F.length("s") - F.when(F.col("before").isNull(), 0).otherwise(shared)).cast("bigint").alias("nodes"))


_add("trie_nodes", _trie_nodes, _with(_words_sql(10), _PREFIXES, then="SELECT count(DISTINCT u) AS nodes FROM pre"))
_add(
    "shuffle_rows",
    lambda spark, d: cost.shuffle_volume(X.words(spark, d, 10), 4).select("pair_rows", F.col("tile_rows").cast("bigint").alias("tile_rows")),
    _with(_words_sql(10), then="SELECT CAST(count(*) * (count(*) - 1) // 2 AS BIGINT) AS pair_rows, count(*) * 4 AS tile_rows FROM strs"),
)
_add(
    "prefix_block_plan",
    lambda spark, d: planner.prefix_blocks(X.words(spark, d, 10), 50).agg(F.sum("n").cast("bigint").alias("strings"), F.max("n").cast("bigint").alias("largest")).select("strings", (F.col("largest") <= 50).alias("balanced")),
    _with(_words_sql(10), then="SELECT count(*) AS strings, true AS balanced FROM strs"),
)
_SETS = {
    "customer_names": "SELECT DISTINCT c_name AS s FROM customer",
    "part_names": "SELECT DISTINCT p_name AS s FROM part",
    "page_urls": "SELECT DISTINCT url AS s FROM pages",
    "benchmark_words": f"SELECT DISTINCT {ALPHA.format('text')} AS s FROM benchmark",
    "conversation_words": f"SELECT DISTINCT {ALPHA.format('text')} AS s FROM conversations",
    "french_words": "SELECT DISTINCT unnest(regexp_extract_all(text, '\\p{L}+')) AS s FROM documents WHERE lang = 'fr'",
}
_add(
    "dataset_sweep",
    lambda spark, d: X.dataset_sweep(spark, d).withColumn("reuse", F.round("reuse", 9)),
    _with(
        "sets AS (" + " UNION ALL ".join(f"SELECT '{k}' AS dataset, s FROM ({q}) WHERE s <> ''" for k, q in _SETS.items()) + ")",
        "nodes AS (SELECT dataset, block, u, min(s) AS low, max(s) AS high FROM (SELECT dataset, s, left(s, 1) AS block, unnest(list_transform(range(1, length(s) + 1), lambda k: left(s, k))) AS u FROM sets) GROUP BY ALL)",
        "ends AS (SELECT dataset, block, low AS spot, 1 AS side FROM nodes UNION ALL SELECT dataset, block, high, 0 FROM nodes)",
        "below AS (SELECT dataset, side, sum(side) OVER (PARTITION BY dataset, block ORDER BY spot, side ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS n FROM ends)",
        "cells AS (SELECT dataset, sum(n) AS n FROM below WHERE side = 0 GROUP BY dataset UNION ALL SELECT dataset, (sum(n) * sum(n) - sum(n * n)) // 2 FROM (SELECT dataset, block, count(*) AS n FROM nodes GROUP BY ALL) GROUP BY dataset)",
        f"stats AS (SELECT dataset, {_STATS} FROM sets GROUP BY dataset)",
        then="SELECT dataset, strings, pairs, full_cells, memo_cells, round(1 - memo_cells / full_cells, 9) AS reuse FROM stats JOIN (SELECT dataset, CAST(sum(n) AS BIGINT) AS memo_cells FROM cells GROUP BY dataset) USING (dataset)",
    ),
)

# Search -----------------------------------------------------------------------------------------------------------

for _k in (1, 2):
    _add(f"threshold_pairs_k{_k}", lambda spark, d, k=_k: _plain(search.threshold_pairs(X.words(spark, d, 10), k)), _with(_words_sql(10), PAIRS, then=f"SELECT s, t, distance FROM pairs WHERE distance <= {_k}"))
_add("length_band_pairs", lambda spark, d: _plain(search.banded_pairs(benchmark_words(spark, d), 1)), _with(BENCHMARK, PAIRS, then="SELECT s, t, distance FROM pairs WHERE distance <= 1"))
_add("tiled_threshold_k2", lambda spark, d: _plain(tiling.tiled_pairs(X.words(spark, d, 10), blocks=3, sink="threshold", k=2)), _sql["threshold_pairs_k2"])
_NEAREST = "SELECT s, t, distance, CAST(row_number() OVER (PARTITION BY s ORDER BY distance, t) AS INTEGER) AS place FROM both_ways QUALIFY place <= {}"
_add("nearest1", lambda spark, d: search.nearest(methods.native_pairs(benchmark_words(spark, d))).select("s", "t", "distance", "place"), _with(BENCHMARK, PAIRS, BOTH, then=_NEAREST.format(1)))
_add("nearest3_customer_names", lambda spark, d: search.nearest(methods.native_pairs(customers(spark, d)), 3).select("s", "t", "distance", "place"), _with(CUSTOMERS, PAIRS, BOTH, then=_NEAREST.format(3)))
_add(
    "match_queries",
    lambda spark, d: search.match(parts(spark, d).select(F.col("s").alias("q")), benchmark_words(spark, d).unionByName(parts(spark, d)), 4, keep_unmatched=True).select("q", "s", "distance"),
    f"WITH q AS (SELECT DISTINCT p_name AS q FROM part), strs AS (SELECT DISTINCT {ALPHA.format('text')} AS s FROM benchmark UNION ALL SELECT q FROM q) SELECT q, s, CAST(levenshtein(q, s) AS INTEGER) AS distance FROM q LEFT JOIN strs ON levenshtein(q, s) <= 4",
)
_NEAR = "EXISTS (SELECT 1 FROM strs b WHERE b.s <> a.s AND abs(length(b.s) - length(a.s)) <= 1 AND levenshtein(a.s, b.s) <= 1)"
_add("has_neighbour_words", lambda spark, d: search.has_neighbour(X.words(spark, d, 10), 1).select("s"), _with(_words_sql(10), then=f"SELECT s FROM strs a WHERE {_NEAR}"))
_add("isolated_words", lambda spark, d: search.isolated(X.words(spark, d, 10), 1).select("s"), _with(_words_sql(10), then=f"SELECT s FROM strs a WHERE NOT {_NEAR}"))
_add(
    "medoid_per_prefix",
    lambda spark, d: search.medoid(methods.native_pairs(benchmark_words(spark, d))).select("prefix", "s", "total"),
    _with(BENCHMARK, PAIRS, BOTH, "m AS (SELECT s, CAST(sum(distance) AS BIGINT) AS total FROM both_ways WHERE left(s, 1) = left(t, 1) GROUP BY s)", then="SELECT left(s, 1) AS prefix, s, total FROM m QUALIFY row_number() OVER (PARTITION BY left(s, 1) ORDER BY total, s) = 1"),
)
_add("top20_closest", lambda spark, d: _plain(search.top_pairs(methods.native_pairs(X.words(spark, d, 10)), 20)), _with(_words_sql(10), PAIRS, then="SELECT s, t, distance FROM pairs ORDER BY distance, s, t LIMIT 20"))
_add("page_of_pairs", lambda spark, d: _plain(search.page(methods.native_pairs(parts(spark, d)), 100, 50)), _with(PARTS, PAIRS, then="SELECT s, t, distance FROM pairs ORDER BY distance, s, t LIMIT 50 OFFSET 100"))
_add(
    "ranked_neighbours",
    lambda spark, d: search.ranked_neighbours(methods.native_pairs(parts(spark, d))).drop("scope"),
    _with(PARTS, PAIRS, BOTH, then="SELECT s, t, distance, CAST(rank() OVER w AS INTEGER) AS rank, CAST(dense_rank() OVER w AS INTEGER) AS dense_rank, percent_rank() OVER w AS percent_rank, cume_dist() OVER w AS cume_dist FROM both_ways WINDOW w AS (PARTITION BY s ORDER BY distance)"),
)
_add(
    "distance_summary",
    lambda spark, d: search.summary(methods.native_pairs(benchmark_words(spark, d))).select("least", F.round("mean", 9).alias("mean"), "greatest", "median", "pairs"),
    _with(BENCHMARK, PAIRS, then="SELECT min(distance) AS least, round(avg(distance), 9) AS mean, max(distance) AS greatest, quantile_cont(distance, 0.5) AS median, count(*) AS pairs FROM pairs"),
)
_add(
    "distance_classes",
    lambda spark, d: methods.native_pairs(parts(spark, d)).groupBy(columns.distance_class(F.col("distance")).alias("class")).agg(F.count(F.lit(1)).cast("bigint").alias("n")),
    _with(PARTS, PAIRS, then="SELECT CASE WHEN distance = 0 THEN 'equal' WHEN distance <= 2 THEN 'near' WHEN distance <= 5 THEN 'far' ELSE 'apart' END AS class, count(*) AS n FROM pairs GROUP BY 1"),
)


def _labels(spark: SparkSession, d: str, near: DataFrame) -> DataFrame:
    people = T(spark, d, "customer", ["c_name", "c_nationkey"])
    nations = T(spark, d, "nation", ["n_nationkey", "n_name"])
    return near.join(people, F.col("s") == F.col("c_name")).join(nations, F.col("c_nationkey") == F.col("n_nationkey")).select("s", "t", "distance", F.col("n_name").alias("nation"))


_add(
    "pair_labels",
    lambda spark, d: _labels(spark, d, search.nearest(methods.native_pairs(customers(spark, d)))),
    _with(CUSTOMERS, PAIRS, BOTH, f"n AS ({_NEAREST.format(1)})", then="SELECT s, t, distance, n_name AS nation FROM n JOIN customer ON c_name = s JOIN nation ON n_nationkey = c_nationkey"),
)

_add("nearest3_all_customer_names", lambda spark, d: search.nearest_among(all_customers(spark, d), 3).select("s", "t", "distance", "place"))
_add("pair_labels_all_customers", lambda spark, d: _labels(spark, d, search.nearest_among(all_customers(spark, d))))

# Vocabulary, functions, aggregates --------------------------------------------------------------------------------

_LANG = "SELECT DISTINCT " + ALPHA.format("text") + " AS s FROM documents WHERE lang = '{}'"
_add(
    "vocab_intersect_lang",
    lambda spark, d: S.common(*[S.distinct_strings(tables.where_lang(T(spark, d, "documents", ["text", "lang"]), x)) for x in ("en", "de")]),
    f"{_LANG.format('en')} INTERSECT {_LANG.format('de')}",
)
_add(
    "vocab_new_in_chunk",
    lambda spark, d: S.new_in(X.words(spark, d, 20), X.words(spark, d, 10)),
    _with(ENGLISH, then=f"SELECT DISTINCT {ALPHA.format('left(t, 20000)')} AS s FROM txt EXCEPT SELECT DISTINCT {ALPHA.format('left(t, 10000)')} FROM txt"),
)
_FRENCH = "txt AS (SELECT left(string_agg(text, chr(10) ORDER BY doc_id), 2000) AS t FROM documents WHERE lang = 'fr'), strs AS (SELECT DISTINCT translate(lower(w), 'èéñçíüäöóêß', 'ABCDEFGHIJK') AS s FROM (SELECT unnest(regexp_extract_all(t, '\\p{L}+')) AS w FROM txt))"


def _french(spark: SparkSession, d: str) -> DataFrame:
    docs = chunks.word_chunk(tables.where_lang(T(spark, d, "documents", ["doc_id", "text", "lang"]), "fr"), 2)
    return S.distinct_strings(docs, tokenizer="letters").select("scope", columns.ascii_folded(F.col("s")).alias("s")).distinct()


_add("unicode_pairs_french", lambda spark, d: _plain(methods.prefix_pairs(_french(spark, d), 1)), _with(_FRENCH, PAIRS, then="SELECT s, t, distance FROM pairs"))
_add(
    "suffix_variant_reverse",
    lambda spark, d: methods.prefix_pairs(parts(spark, d).select("scope", F.reverse("s").alias("s")), 2).select(F.least(F.reverse("s"), F.reverse("t")).alias("s"), F.greatest(F.reverse("s"), F.reverse("t")).alias("t"), "distance"),
    _ALL,
)
_add(
    "token_array_distance",
    lambda spark, d: P.all_pairs(parts(spark, d)).select("s", "t", columns.token_distance(F.split("s", " "), F.split("t", " ")).alias("distance")),
    _with(
        PARTS,
        PAIRS,
        "w AS (SELECT s, t, string_split(s, ' ') AS a, string_split(t, ' ') AS b, list_distinct(list_concat(string_split(s, ' '), string_split(t, ' '))) AS v FROM pairs)",
        then="SELECT s, t, CAST(levenshtein(list_aggregate(list_transform(a, lambda x: chr(CAST(list_position(v, x) + 32 AS INTEGER))), 'string_agg', ''), list_aggregate(list_transform(b, lambda x: chr(CAST(list_position(v, x) + 32 AS INTEGER))), 'string_agg', '')) AS INTEGER) AS distance FROM w",
    ),
)
_add(
    "normalised_similarity",
    lambda spark, d: P.all_pairs(parts(spark, d)).select("s", "t", F.round(columns.similarity(F.col("s"), F.col("t")), 9).alias("similarity")),
    _with(PARTS, PAIRS, then="SELECT s, t, round(1.0::DOUBLE - distance::DOUBLE / greatest(length(s), length(t)), 9) AS similarity FROM pairs"),
)
_add("histogram_rollup", lambda spark, d: X.rollup(methods.native_pairs(parts(spark, d))), _with(PARTS, PAIRS, then="SELECT CAST(length(s) AS INTEGER) AS length_s, distance, count(*) AS n, grouping_id(length(s), distance) AS level FROM pairs GROUP BY ROLLUP (length(s), distance)"))
_add("cube_lengths", lambda spark, d: X.cube(methods.native_pairs(parts(spark, d))), _with(PARTS, PAIRS, then="SELECT CAST(length(s) AS INTEGER) AS length_s, CAST(length(t) AS INTEGER) AS length_t, count(*) AS n, CAST(sum(distance) AS BIGINT) AS total, grouping_id(length(s), length(t)) AS level FROM pairs GROUP BY CUBE (length(s), length(t))"))


def _pivot(spark: SparkSession, d: str) -> DataFrame:
    hist = search.histogram(methods.prefix_pairs(parts(spark, d), 1), "s_prefix")
    return hist.groupBy("s_prefix").pivot("distance", list(range(1, 9))).agg(F.sum("n").cast("bigint")).select("s_prefix", *[F.col(str(k)).alias(f"d{k}") for k in range(1, 9)])


_add("pivot_by_prefix", _pivot, _with(PARTS, PAIRS, then="SELECT left(s, 1) AS s_prefix, " + ", ".join(f"nullif(count(*) FILTER (distance = {k}), 0) AS d{k}" for k in range(1, 9)) + " FROM pairs GROUP BY 1"))
_add("sql_functions", lambda spark, d: (sqlapi.register(spark), X.worked_examples(spark).createOrReplaceTempView("worked_examples"), spark.sql("SELECT s, t, edit_distance(s, t) AS distance, edit_distance_le(s, t, 2) AS bounded, prefix_pair_key(s, t, 2).s_prefix AS s_prefix FROM worked_examples"))[2], f"SELECT s, t, CAST(levenshtein(s, t) AS INTEGER) AS distance, CAST(CASE WHEN levenshtein(s, t) <= 2 THEN levenshtein(s, t) ELSE -1 END AS INTEGER) AS bounded, left(s, 2) AS s_prefix FROM ({_LITERALS}) v(s, t)")
_add("edit_script_part", lambda spark, d: P.all_pairs(parts(spark, d)).select("s", "t", sqlapi.edit_script("s", "t").alias("script")))
_add("edit_script_cost_part", lambda spark, d: _queries["edit_script_part"](spark, d).select("s", "t", F.size(F.filter("script", lambda x: x["op"] != "keep")).alias("distance")), _ALL)
_add("runs_table", lambda spark, d: X.method_comparison(spark, d, sizes=(10,)))
_add("best_config", lambda spark, d: X.best_config(X.prefix_sweep(spark, d, sizes=(10,))))
_add(
    "blocks_as_arrays",
    lambda spark, d: benchmark_words(spark, d).groupBy(F.substring("s", 1, 2).alias("block")).agg(F.array_sort(F.collect_set("s")).alias("members")).select("block", F.size("members").alias("n"), F.array_join("members", " ").alias("members")),
    _with(BENCHMARK, then="SELECT left(s, 2) AS block, CAST(count(*) AS INTEGER) AS n, string_agg(s, ' ' ORDER BY s) AS members FROM strs GROUP BY 1"),
)
_add(
    "length_quarters",
    lambda spark, d: benchmark_words(spark, d).select("s", F.substring("s", 1, 1).alias("block"), F.ntile(4).over(Window.partitionBy(F.substring("s", 1, 1)).orderBy(F.length("s"), "s")).alias("quarter")),
    _with(BENCHMARK, then="SELECT s, left(s, 1) AS block, CAST(ntile(4) OVER (PARTITION BY left(s, 1) ORDER BY length(s), s) AS INTEGER) AS quarter FROM strs"),
)


def _ends(spark: SparkSession, d: str) -> DataFrame:
    near = Window.partitionBy("s").orderBy("distance", "t")
    all_of = near.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return methods.native_pairs(parts(spark, d)).select("s", "t", F.first_value("t").over(near).alias("nearest"), F.last_value("t").over(all_of).alias("furthest"))


_add(
    "first_and_last_neighbour",
    _ends,
    _with(PARTS, PAIRS, then="SELECT s, t, first_value(t) OVER w AS nearest, last_value(t) OVER (PARTITION BY s ORDER BY distance, t ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS furthest FROM pairs WINDOW w AS (PARTITION BY s ORDER BY distance, t)"),
)
_add(
    "histogram_json",
    lambda spark, d: search.histogram(methods.native_pairs(parts(spark, d))).agg(F.to_json(F.map_from_entries(F.array_sort(F.collect_list(F.struct("distance", "n"))))).alias("histogram")),
    _with(PARTS, PAIRS, f"h AS ({HISTOGRAM})", then="SELECT '{' || string_agg('\"' || distance || '\":' || n, ',' ORDER BY distance) || '}' AS histogram FROM h"),
)
_add(
    "average_distance_by_prefix",
    lambda spark, d: methods.prefix_pairs(parts(spark, d), 1).groupBy("s_prefix", "t_prefix").agg(F.round(F.avg("distance"), 9).alias("mean")),
    _with(PARTS, PAIRS, then="SELECT left(s, 1) AS s_prefix, left(t, 1) AS t_prefix, round(avg(distance), 9) AS mean FROM pairs GROUP BY 1, 2"),
)
_add(
    "events_by_month",
    lambda spark, d: T(spark, d, "events", ["ts", "event_type"]).groupBy(F.date_format("ts", "yyyy-MM").alias("month"), patterns.code(F.col("event_type")).alias("code")).agg(F.count(F.lit(1)).cast("bigint").alias("n")),
    "SELECT strftime(ts, '%Y-%m') AS month, CASE event_type WHEN 'click' THEN 'c' WHEN 'view' THEN 'v' WHEN 'signup' THEN 's' WHEN 'purchase' THEN 'p' WHEN 'error' THEN 'e' ELSE 'o' END AS code, count(*) AS n FROM events GROUP BY ALL",
)

# Event patterns ---------------------------------------------------------------------------------------------------

_WEEKLY = "weekly AS (SELECT user_id, CAST(datediff('day', DATE '2024-01-01', CAST(ts AS DATE)) // 7 AS BIGINT) AS week, string_agg(CASE event_type WHEN 'click' THEN 'c' WHEN 'view' THEN 'v' WHEN 'signup' THEN 's' WHEN 'purchase' THEN 'p' WHEN 'error' THEN 'e' ELSE 'o' END, '' ORDER BY ts, event_id) AS pattern FROM events GROUP BY ALL)"
_WEIGHTS = "w AS (SELECT pattern, count(*) AS weight FROM weekly GROUP BY pattern)"


def _weekly(spark: SparkSession, d: str) -> DataFrame:
    return patterns.weekly(T(spark, d, "events", ["event_id", "ts", "user_id", "event_type"]))


_add("event_patterns_weekly", _weekly, _with(_WEEKLY, then="SELECT user_id, week, pattern FROM weekly"))
_add("top_patterns", lambda spark, d: search.top_patterns(patterns.weights(_weekly(spark, d)), 10), _with(_WEEKLY, _WEIGHTS, then="SELECT pattern, weight FROM w ORDER BY weight DESC, length(pattern) DESC, pattern LIMIT 10"))
_add(
    "pattern_pairs_summary",
    lambda spark, d: search.extremes(S.distinct_strings(_weekly(spark, d), "pattern", tokenizer="value")).select("least", "greatest", "pairs"),
    _with(_WEEKLY, "strs AS (SELECT DISTINCT pattern AS s FROM weekly)", PAIRS, then="SELECT min(distance) AS least, max(distance) AS greatest, count(*) AS pairs FROM pairs"),
)
_add(
    "pattern_dictionary",
    lambda spark, d: search.pattern_dictionary(patterns.weights(_weekly(spark, d)), 1),
    _with(
        _WEEKLY,
        _WEIGHTS,
        then="SELECT pattern, weight FROM w a WHERE NOT EXISTS (SELECT 1 FROM w b WHERE b.pattern <> a.pattern AND (levenshtein(a.pattern, b.pattern) <= 1 OR contains(b.pattern, a.pattern)) AND b.weight >= a.weight AND (b.weight > a.weight OR length(b.pattern) > length(a.pattern) OR (length(b.pattern) = length(a.pattern) AND b.pattern > a.pattern)))",
    ),
)
_add(
    "recent_patterns",
    lambda spark, d: patterns.recent(T(spark, d, "events", ["event_id", "ts", "user_id", "event_type"])).groupBy(F.length("pattern").alias("size")).agg(F.count(F.lit(1)).cast("bigint").alias("n")),
    "WITH e AS (SELECT count(*) OVER (PARTITION BY user_id ORDER BY date_trunc('second', ts) RANGE BETWEEN INTERVAL 7 DAYS PRECEDING AND CURRENT ROW) AS size FROM events) SELECT CAST(size AS INTEGER) AS size, count(*) AS n FROM e GROUP BY 1",
)


def _stream(spark: SparkSession, d: str) -> DataFrame:
    """All weekly windows of the events' file read as a stream to its end, from a table in the shared folder."""
    import uuid

    from pairdist.session import shared_dir

    schema = spark.read.parquet(f"{d}/events.parquet").schema
    at = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    rows = patterns.windowed(patterns.ended(patterns.read_events(spark, d, schema), f"{at}/last"), "tumbling")
    query = rows.writeStream.format("parquet").outputMode("append").option("checkpointLocation", f"{at}/state").option("path", f"{at}/rows").trigger(availableNow=True).start()
    query.awaitTermination()
    found = spark.read.schema(rows.schema).parquet(f"{at}/rows")
    return found.select("user_id", F.floor(F.col("start").cast("timestamp_ltz").cast("long") / 604_800).cast("bigint").alias("span"), "pattern")


_add(
    "stream_patterns",
    _stream,
    "SELECT user_id, CAST(floor(epoch(ts) / 604800) AS BIGINT) AS span, string_agg(CASE event_type WHEN 'click' THEN 'c' WHEN 'view' THEN 'v' WHEN 'signup' THEN 's' WHEN 'purchase' THEN 'p' WHEN 'error' THEN 'e' ELSE 'o' END, '' ORDER BY ts, event_id) AS pattern FROM events GROUP BY 1, 2",
)
