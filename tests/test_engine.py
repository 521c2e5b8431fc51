"""Methods, measures, search and streaming as Spark plans."""

import random

import pytest
from pyspark.sql import functions as F

from pairdist import catalog, schemas
from pairdist.functions import columns, sqlapi
from pairdist.functions.kernels import row_distance
from pairdist.operators import methods, pairs as P, search, strings as S, tiling
from pairdist.plans import cost, experiments as X, planner
from pairdist.sources import chunks, tables
from pairdist.streaming import patterns

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def words():
    rng = random.Random(9)
    return sorted({"".join(rng.choices("abcé", k=rng.randint(1, 6))) for _ in range(45)} | {"", "a", "ab"})


@pytest.fixture(scope="module")
def strings(spark, words):
    return spark.createDataFrame([(1, w) for w in words] + [(2, w) for w in words[:6]], schemas.STRINGS).cache()


@pytest.fixture(scope="module")
def truth(words):
    every = {(1, s, t): row_distance(s, t) for i, s in enumerate(words) for t in words[i + 1 :]}
    return every | {(2, s, t): row_distance(s, t) for i, s in enumerate(words[:6]) for t in words[:6][i + 1 :]}


def as_dict(df):
    rows = df.select("scope", "s", "t", "distance").collect()
    out = {(r.scope, r.s, r.t): r.distance for r in rows}
    assert len(out) == len(rows)
    return out


def test_every_method_gives_the_same_pairs(strings, truth):
    for df in (
        methods.native_pairs(strings), methods.sequential_pairs(strings), methods.round_robin_pairs(strings, 3, 2), methods.round_robin_pairs(strings, 1),
        *[methods.prefix_pairs(strings, p, r) for p, r in ((0, 1), (1, 4), (2, 3), (5, None))], methods.prefix_pairs(strings, 1, max_cells=10), tiling.tiled_pairs(strings, blocks=3), tiling.tiled_pairs(strings),
    ):
        assert as_dict(df) == truth


def test_source_orientation_and_options(spark, truth):
    docs = spark.createDataFrame([(1, "mango gate mad"), (2, "gate apple")], "doc_id long, text string")
    seen = S.first_seen(docs)
    got = {(r.s, r.t) for r in methods.prefix_pairs(seen, 1, orientation="source").collect()}
    assert ("mango", "gate") in got and ("gate", "apple") in got and len(got) == 6
    assert P.all_pairs(seen, include_self=True).count() == 10 and P.all_pairs(seen, ordered=True).count() == 12


def test_sinks_of_tiles(strings, truth):
    hist = {(r.scope, r.distance): r.n for r in tiling.tiled_pairs(strings, 3, "histogram").collect()}
    want = {}
    for (scope, _, _), d in truth.items():
        want[scope, d] = want.get((scope, d), 0) + 1
    assert hist == want
    assert as_dict(tiling.tiled_pairs(strings, 3, "threshold", 1)) == {k: d for k, d in truth.items() if d <= 1}


def test_cells_by_formula_by_count_and_by_kernel(strings):
    one = strings.where("scope = 1 and s <> ''")
    before = 0
    for p in (0, 1, 2, 3, 9):
        closed, listed = cost.memo_cells(one, p).first().memo_cells, cost.memo_cells(one, p, mode="enumerate").first().memo_cells
        kernel = methods.prefix_pairs(one, p, stats=True).agg(F.sum("misses")).first()[0]
        assert closed == listed == kernel and closed >= before
        before = closed
    full = cost.string_stats(one).first()
    assert before == full.full_cells == methods.sequential_pairs(one, stats=True).agg(F.sum("misses")).first()[0]
    assert cost.memo_cells(one, 0).first().memo_cells == cost.memo_cells(one, 1).first().memo_cells
    by_r = [cost.memo_cells(one, num_reducers=r).first().memo_cells for r in (1, 2, 4)]
    assert by_r == sorted(by_r) and by_r[0] == cost.memo_cells(one, 0).first().memo_cells


def test_threshold_join_loses_nothing(strings, truth):
    for k in (1, 2, 3):
        want = {key: d for key, d in truth.items() if d <= k}
        assert as_dict(search.threshold_pairs(strings, k)) == want == as_dict(search.banded_pairs(strings, k))
    near = {(r.scope, r.s) for r in search.has_neighbour(strings, 1).collect()}
    far = {(r.scope, r.s) for r in search.isolated(strings, 1).collect()}
    assert not near & far and len(near | far) == strings.count()


def test_planner(strings):
    found = planner.estimate(strings)
    assert found["strings"] == strings.count() and found["memo_cells"] <= found["full_cells"]
    with pytest.raises(planner.PairBudgetExceeded):
        planner.estimate(strings, max_pairs=10)
    blocks = planner.prefix_blocks(strings.where("scope = 1"), 5).collect()
    assert sum(b.n for b in blocks) == strings.where("scope = 1").count() and all(b.n <= 5 for b in blocks)
    assert planner.all_distances(strings).count() == cost.string_stats(strings).agg(F.sum("pairs")).first()[0]


def test_columns(spark):
    df = spark.createDataFrame([("kitten", "sitting"), ("", "ab"), ("ab", ""), ("", ""), ("é", "e"), ("𝒳a", "a")], "s string, t string")
    for r in df.select("s", "t", columns.dp_distance(F.col("s"), F.col("t")).alias("fold"), columns.distance(F.col("s"), F.col("t")).alias("d"), sqlapi.distance_arrow("s", "t").alias("a"), sqlapi.memo_distance_udf("s", "t").alias("m")).collect():
        assert r.fold == r.d == r.a == r.m == row_distance(r.s, r.t)


def test_sql_surface(spark):
    sqlapi.register(spark)
    assert spark.sql("select edit_distance('tea', 'pet')").first()[0] == 2
    spark.createDataFrame([("g", "tea"), ("g", "pet"), ("g", "pet"), ("h", "x")], "g string, s string").createOrReplaceTempView("grouped_strings")
    rows = spark.sql("select * from all_pairs_in(table(grouped_strings) partition by g order by s)").collect()
    assert [tuple(r) for r in rows] == [("pet", "tea", 2)]
    assert spark.sql("select count(*) from values ('tea', 'pet') v(s, t), lateral edit_cells(s, t)").first()[0] == 9
    assert spark.table("grouped_strings").groupBy("g").agg(sqlapi.medoid_of("s").alias("m")).where("g = 'h'").first().m == "x"


def test_chunks_cut_the_joined_text(spark):
    docs = spark.createDataFrame([(5, "abc " * 300), (1, "xy " * 500), (9, None), (7, "é" * 1999)], "doc_id long, text string")
    joined = "\n".join(["xy " * 500, "abc " * 300, "é" * 1999, ""])
    first = {r.doc_id: r.text for r in chunks.word_chunk(docs, 2).collect()}
    assert "\n".join(first[k] for k in sorted(first)) == joined[:2000]
    for r in chunks.cut_chunks(docs, 1).groupBy("chunk_id").agg(F.sum(F.length("text")).alias("n")).collect():
        part = joined[r.chunk_id * 1000 : (r.chunk_id + 1) * 1000]
        assert r.n == len(part.replace("\n", ""))


def test_sources_and_sinks(spark, strings, tmp_path):
    for kind in ("csv", "json", "orc", "parquet"):
        tables.write(strings.where("s <> ''"), kind, str(tmp_path / kind))
        assert tables.read(spark, kind, str(tmp_path / kind), schemas.STRINGS).exceptAll(strings).count() == 0
    tables.write_pairs(methods.native_pairs(strings), str(tmp_path / "pairs"))
    assert spark.read.parquet(str(tmp_path / "pairs")).count() == methods.native_pairs(strings).count()
    (tmp_path / "a.txt").write_text("one\ntwo")
    assert tables.text_files(spark, str(tmp_path / "a.txt")).count() == 1 and tables.text_files(spark, str(tmp_path / "a.txt"), False).count() == 2
    with pytest.raises(TypeError):
        S.distinct_strings(strings, "scope")
    assert "script" not in tables.page_text(tables.table(spark, SF, "pages")).first().text


def test_runs(spark):
    runs = X.prefix_sweep(spark, SF, sizes=(1,), lengths=(1, 2), repeats=2)
    assert runs.count() == 4 and cost.summarise(runs).count() == 2
    assert X.pivot(runs, "prefix_length", [1, 2], "memo_cells").columns == ["kb", "1", "2"]
    assert cost.scaling(runs.where("repeat = 0"), "prefix_length", "memo_cells").where("change >= 0").count() == 1
    assert cost.speedup(runs.withColumn("method", F.lit("sequential"))).where("speedup > 0").count() == 4


def test_stream_equals_batch(spark, tmp_path):
    events = spark.read.parquet(f"{SF}/events.parquet")
    rows = events.withColumn("ts", F.col("ts").cast("timestamp"))
    rows.write.parquet(str(tmp_path / "events.parquet"))
    stream = spark.readStream.schema(rows.schema).parquet(str(tmp_path / "events.parquet"))
    for kind in ("tumbling", "sliding", "session"):
        q = patterns.windowed(patterns.ended(stream, str(tmp_path / f"last_{kind}")), kind).writeStream.format("memory").queryName(f"w_{kind}").outputMode("append").trigger(availableNow=True).start()
        q.awaitTermination()
        got = {tuple(r) for r in spark.table(f"w_{kind}").collect()}
        want = {tuple(r) for r in patterns.windowed(rows, kind).collect()}
        assert got == want and len(spark.table(f"w_{kind}").collect()) == len(got)


def test_blocks_part_all_strings_and_adaptive_groups_equal_plain_pairs(spark):
    rows = [(1, "common lead " + x) for x in ("", "a", "ab", "abc", "abd", "b", "ba", "bb")] + [(1, ""), (1, "c")]
    strings = spark.createDataFrame(rows, "scope bigint, s string")
    blocks = planner.prefix_blocks(strings, 2)
    assert blocks.agg(F.sum("n")).first()[0] == 10 and blocks.agg(F.max("n")).first()[0] <= 2
    got = {(r.s, r.t, r.distance) for r in methods.adaptive_pairs(strings, blocks).collect()}
    assert got == {(r.s, r.t, r.distance) for r in methods.native_pairs(strings).collect()} and len(got) == 45


@pytest.mark.parametrize("k", [0, 1, 3])
def test_match_equals_plain_comparison(spark, k):
    q, s = ["abcdef", "abc", "", "a", "xbcdyf", "bcdefa"], ["abcdef", "abcde", "abxdef", "b", "", "fabcde", "abcdefgh"]
    queries, known = (spark.createDataFrame([(x,) for x in xs], f"{n} string") for n, xs in (("q", q), ("s", s)))
    got = {(r.q, r.s) for r in search.match(queries, known, k).collect()}
    assert got == {(a, b) for a in q for b in s if row_distance(a, b) <= k}
    assert {r.q for r in search.match(queries, known, k, keep_unmatched=True).collect()} == set(q)


def test_incremental_pairs(spark, tmp_path):
    run = patterns.incremental_pairs(str(tmp_path / "known"), str(tmp_path / "pairs"))
    parts = [["abc", "abd"], ["abd", "xyz"], ["q"]]
    for number, part in enumerate(parts):
        for _ in range(2):  # a repeated batch changes nothing
            run(spark.createDataFrame([(s,) for s in part], "s string"), number)
    got = {(r.s, r.t): r.distance for r in spark.read.parquet(str(tmp_path / "pairs")).collect()}
    known = ["abc", "abd", "q", "xyz"]
    assert got == {(s, t): row_distance(s, t) for i, s in enumerate(known) for t in known[i + 1 :]}


def test_as_of_and_overlap(spark):
    e = spark.createDataFrame([(1, 7, "2024-01-02"), (2, 7, "2024-01-05"), (3, 8, "2024-01-05")], "event_id long, user_id long, ts string").withColumn("ts", F.to_timestamp("ts"))
    v = spark.createDataFrame([(7, "2024-01-02", "a"), (7, "2024-01-04", "b")], "user_id long, ts string, version string").withColumn("ts", F.to_timestamp("ts"))
    assert {r.event_id: r.version for r in patterns.dictionary_as_of(e, v).collect()} == {1: "a", 2: "b", 3: None}
    s = spark.createDataFrame([(1, "2024-01-01", "2024-01-03"), (2, "2024-01-02", "2024-01-09"), (3, "2024-01-04", "2024-01-05")], "id int, begin string, end string").withColumns({"begin": F.to_timestamp("begin"), "end": F.to_timestamp("end")})
    assert {tuple(r) for r in patterns.overlapping(s).collect()} == {(1, 2), (2, 3)}




def test_entry_and_some_queries_equal_their_sql(spark):
    import duckdb

    import __spark_entry__ as entry

    assert entry.entry(spark).columns == ["distance", "n"]
    con = duckdb.connect()
    for name in ("documents", "part", "customer", "nation", "benchmark", "events", "pages"):
        con.execute(f"create view {name} as select * from read_parquet('{SF}/{name}.parquet')")
    for name in ("edit_distance_literals", "pairs_round_robin_part_r2", "pairs_prefix_part_p2", "memo_cells_part_p2", "threshold_pairs_k1", "event_patterns_weekly", "unicode_pairs_french", "cube_lengths"):
        df = catalog.queries()[name](spark, SF)
        columns_ = sorted(df.columns)
        got = sorted((tuple(r[c] for c in columns_) for r in df.collect()), key=repr)
        cursor = con.execute(catalog.oracle_sql()[name])
        names = [x[0] for x in cursor.description]
        want = sorted((tuple(r[names.index(c)] for c in columns_) for r in cursor.fetchall()), key=repr)
        assert got == want, name


def test_stream_dictionary_and_matches(spark, tmp_path):
    rows = spark.createDataFrame([("cv", "2024-01-01"), ("cv", "2024-01-02"), ("ve", "2024-01-03"), ("cvv", "2024-01-04")], "pattern string, start string").withColumn("start", F.to_timestamp("start"))
    rows.write.parquet(str(tmp_path / "patterns"))
    stream = spark.readStream.schema(rows.schema).parquet(str(tmp_path / "patterns"))
    q = patterns.dictionary(stream).writeStream.format("memory").queryName("kept_patterns").outputMode("update").trigger(availableNow=True).start()
    assert q.awaitTermination(60)
    assert {(r.pattern, r.weight) for r in spark.table("kept_patterns").collect()} == {(r.pattern, r.weight) for r in patterns.dictionary(rows).collect()} == {("cv", 2), ("cvv", 1), ("ve", 1)}
    q = patterns.matched(stream, rows.where("pattern = 'cv'").select("pattern").distinct(), 1).writeStream.format("memory").queryName("near_patterns").trigger(availableNow=True).start()
    assert q.awaitTermination(60)
    assert sorted(r.pattern for r in spark.table("near_patterns").collect()) == ["cv", "cv", "cvv"]


def test_new_strings_on_a_stream(spark, tmp_path):
    rows = spark.createDataFrame([("a", "2024-01-01"), ("b", "2024-01-01"), ("a", "2024-01-02")], "s string, ts string").withColumn("ts", F.to_timestamp("ts"))
    rows.write.parquet(str(tmp_path / "strings"))
    stream = spark.readStream.schema(rows.schema).parquet(str(tmp_path / "strings"))
    q = patterns.new_strings(stream, "s", "5 days").writeStream.format("memory").queryName("new_strings").trigger(availableNow=True).start()
    q.awaitTermination()
    assert sorted(r.s for r in spark.table("new_strings").collect()) == ["a", "b"]


def plain_histogram(scopes):
    found = {}
    for scope, strings in scopes.items():
        for i, s in enumerate(own := sorted(strings)):
            for t in own[i + 1 :]:
                key = scope, row_distance(s, t)
                found[key] = found.get(key, 0) + 1
    return found


def table_file(spark, directory, name, rows, schema):
    spark.createDataFrame(rows, schema).coalesce(1).write.parquet(f"{directory}/{name}.parquet")


@pytest.mark.parametrize("method", ["tiled", "native", "prefix"])
def test_full_text_compares_every_chunk(spark, tmp_path, method):
    rng = random.Random(4)
    own = ["".join(rng.choices("abc", k=rng.randint(1, 5))) for _ in range(12)]
    texts = [" ".join(rng.choices(own, k=900)) for _ in range(14)]
    table_file(spark, tmp_path, "documents", [(i, t, "en") for i, t in enumerate(texts)], "doc_id long, text string, lang string")
    joined = "\n".join(texts)
    pieces = {c: set(joined[c * 10_000 : (c + 1) * 10_000].split()) for c in range(-(-len(joined) // 10_000))}
    rows = catalog.queries()[f"full_text_{method}_all_chunks_hist"](spark, str(tmp_path)).collect()
    assert len(pieces) > 4 and {(r.scope, r.distance): r.n for r in rows} == plain_histogram(pieces)


def test_nearest_names_are_sought_among_all_customers(spark, tmp_path):
    rng = random.Random(6)
    people = [(100 + 10 * k, "".join(rng.choices("abc", k=6)) + f"{k:02d}", k % 3) for k in range(40)]
    table_file(spark, tmp_path, "customer", people, "c_custkey long, c_name string, c_nationkey long")
    table_file(spark, tmp_path, "nation", [(k, f"n{k}") for k in range(3)], "n_nationkey long, n_name string")
    names = {name: f"n{nation}" for _, name, nation in people}
    want = {(s, t, d, place + 1) for s in names for place, (d, t) in enumerate(sorted((row_distance(s, t), t) for t in names if t != s)[:3])}
    run = lambda name: {tuple(r) for r in catalog.queries()[name](spark, str(tmp_path)).collect()}
    assert run("nearest3_all_customer_names") == want
    assert run("pair_labels_all_customers") == {(s, t, d, names[s]) for s, t, d, place in want if place == 1}


def test_prefix_pairs_of_every_document(spark, tmp_path):
    rng = random.Random(8)
    texts = {i: [f"{''.join(rng.choices('abcd', k=rng.randint(1, 4)))}" for _ in range(n)] for i, n in enumerate((5, 30, 150))}
    table_file(spark, tmp_path, "documents", [(i, " ".join(t)) for i, t in texts.items()], "doc_id long, text string")
    rows = catalog.queries()["pairs_prefix_all_scopes_hist"](spark, str(tmp_path)).collect()
    assert len(set(texts[2])) > 40 and {(r.scope, r.distance): r.n for r in rows} == plain_histogram({i: set(t) for i, t in texts.items()})


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_prefix_histogram_of_tiles_moves_strings_and_loses_no_pair(spark, strings, truth, tmp_path):
    want = {}
    for (scope, _, _), d in truth.items():
        want[scope, d] = want.get((scope, d), 0) + 1
    for block in (5, 40, 4096):
        assert {(r.scope, r.distance): r.n for r in tiling.histogram(strings, 1, block=block).collect()} == want
    assert {(r.scope, r.distance): r.n for r in methods.prefix_histogram(strings, 2).collect()} == want
    table_file(spark, tmp_path, "documents", [(1, "abc abd", "en")], "doc_id long, text string, lang string")
    assert "s_prefix" not in plan_of(catalog.queries()["full_text_prefix_all_chunks_hist"](spark, str(tmp_path)))


def test_native_histogram_packs_strings(spark, tmp_path):
    rng = random.Random(3)
    kinds = [1, 2, 3, 4, 5, 6, 8, 11, 12, 13, 14, 15, 16, 20]
    rows = {(scope, "".join(rng.choices("abz", k=rng.choice(kinds)))) for scope in (1, 2) for _ in range(90 * scope)}
    rows |= {(1, ""), (1, "Ä b"), (1, "ab\n"), (2, "x" * 70), (3, "é"), (4, "one"), (5, "abc"), (5, "abd"), (None, "a"), (None, "b")}
    want = plain_histogram({scope: {s for c, s in rows if c == scope} for scope in range(1, 6)})
    strings = spark.createDataFrame(list(rows), "scope bigint, s string")
    assert {(r.scope, r.distance): r.n for r in methods.native_histogram(strings).collect()} == want
    table_file(spark, tmp_path, "documents", [(1, "abc abd", "en")], "doc_id long, text string, lang string")
    found = catalog.queries()["full_text_native_all_chunks_hist"](spark, str(tmp_path))
    assert found.dtypes == [("scope", "bigint"), ("distance", "int"), ("n", "bigint")] and "bit_count" in plan_of(found) and "MapInArrow" not in plan_of(found)


def test_all_scopes_move_no_pairs(spark, tmp_path):
    table_file(spark, tmp_path, "documents", [(1, "abc abd"), (2, None), (3, "one")], "doc_id long, text string")
    found = catalog.queries()["pairs_prefix_all_scopes_hist"](spark, str(tmp_path))
    assert "s_prefix" not in plan_of(found) and [tuple(r) for r in found.collect()] == [(1, 1, 1)]


def test_group_sizes_follow_from_block_sizes(spark, tmp_path):
    for sizes in ([3, 4, 2], [5], [9, 1], [1], []):
        blocks = spark.createDataFrame([(str(k), 1, n) for k, n in enumerate(sizes)], "block string, p int, n long")
        groups = [n * m for i, n in enumerate(sizes) for m in sizes[i + 1 :]] + [n * (n - 1) // 2 for n in sizes]
        assert tuple(cost.block_profile(blocks).first()) == (sum(groups), max(groups, default=None))
    rows = [(1, "common lead " + x) for x in ("", "a", "ab", "abc", "abd", "b", "ba", "bb")] + [(1, ""), (1, "c")]
    strings = spark.createDataFrame(rows, "scope bigint, s string")
    blocks = planner.prefix_blocks(strings, 2)
    n = methods.adaptive_pairs(strings, blocks).groupBy("s_block", "t_block").count().agg(F.sum("count"), F.max("count")).first()
    assert tuple(cost.block_profile(blocks).first()) == tuple(n)
    table_file(spark, tmp_path, "customer", [("ab",), ("ac",)], "c_name string")
    assert "s_block" not in plan_of(catalog.queries()["adaptive_balance_customer_names"](spark, str(tmp_path)))


def test_adaptive_histogram_equals_its_pairs(spark, tmp_path):
    rows = [(k % 2, f"name {k * 37 % 1000:04d}") for k in range(90)] + [(1, ""), (1, "name")]
    strings = spark.createDataFrame(rows, "scope bigint, s string")
    want = {(r.scope, r.distance): r.n for r in search.histogram(methods.native_pairs(strings), "scope").collect()}
    blocks = planner.prefix_blocks(strings, 7)
    assert {(r.scope, r.distance): r.n for r in methods.adaptive_histogram(strings, blocks).collect()} == want
    assert {(r.scope, r.distance): r.n for r in tiling.histogram(methods.placed(strings, blocks), key=F.col("block"), block=20).collect()} == want
    table_file(spark, tmp_path, "customer", [("ab",), ("ac",)], "c_name string")
    assert "s_block" not in plan_of(catalog.queries()["pairs_adaptive_customer_names"](spark, str(tmp_path)))


@pytest.mark.parametrize("k", [1, 3])
def test_nearest_without_pairs_equals_nearest_of_pairs(spark, strings, k):
    more = [(3, f"customer {n:03d}") for n in range(60)] + [(3, "quite another"), (3, "x"), (4, "alone"), (5, "a"), (5, "b")]
    every = strings.unionByName(spark.createDataFrame(more, schemas.STRINGS))
    want = {tuple(r) for r in search.nearest(methods.native_pairs(every), k).select("scope", "s", "t", "distance", "place").collect()}
    for block in (7, 4096):
        got = [tuple(r) for r in search.nearest_among(every, k, block).select("scope", "s", "t", "distance", "place").collect()]
        assert set(got) == want and len(got) == len(want)


def test_nearest_names_form_no_pairs(spark, tmp_path):
    table_file(spark, tmp_path, "customer", [(1, "ab", 1), (2, "ac", 1)], "c_custkey long, c_name string, c_nationkey long")
    table_file(spark, tmp_path, "nation", [(1, "n")], "n_nationkey long, n_name string")
    for name in ("nearest3_all_customer_names", "pair_labels_all_customers"):
        assert "levenshtein" not in plan_of(catalog.queries()[name](spark, str(tmp_path))).lower()


@pytest.mark.parametrize("own", [["abc", "abd", "q", "xxxxxxxxxx"], ["aaaa", "bbbb", "cccccc"], ["one"], [], ["", "zz"], [f"{'cvspe'[n % 5]}{n * 7919 % 3125:05d}"[: 1 + n % 6] for n in range(300)]])
def test_extremes_equal_the_summary_of_all_pairs(spark, own):
    strings = spark.createDataFrame([(0, s) for s in set(own)], schemas.STRINGS)
    want = search.summary(methods.native_pairs(strings)).select("scope", "least", "greatest", "pairs").collect()
    assert search.extremes(strings).collect() == want


@pytest.mark.parametrize("name", ["edit_distance_literals", "distance_table_fig1", "prefix_key_examples"])
def test_worked_queries_read_a_table_and_equal_their_sql(spark, tmp_path, name):
    import duckdb

    texts = ["Tea, pet tea", "tea pet", None, "", "12 34", "word", "levenshtein\nmeilenstein", "Éa b", "zoo zoo"]
    table_file(spark, tmp_path, "documents", [(k, x, "en" if k < 7 else "de") for k, x in enumerate(texts)], "doc_id long, text string, lang string")
    con = duckdb.connect()
    con.execute(f"create view documents as select * from read_parquet('{tmp_path}/documents.parquet/*.parquet')")
    df = catalog.queries()[name](spark, str(tmp_path))
    assert df.inputFiles() or "documents" in plan_of(df)
    cursor = con.execute(catalog.oracle_sql()[name])
    names = [x[0] for x in cursor.description]
    assert sorted(map(tuple, df.select(names).collect())) == sorted(cursor.fetchall())


def test_worked_examples_by_every_way(spark):
    df = X.worked_examples(spark).select("s", "t", columns.distance(F.col("s"), F.col("t")).alias("d"), sqlapi.memo_distance_udf("s", "t").alias("m"), columns.dp_distance(F.col("s"), F.col("t")).alias("f"))
    assert all(r.d == r.m == r.f == row_distance(r.s, r.t) for r in df.collect())
