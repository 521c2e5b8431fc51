"""Secret scan in DataFrame functions only.

Base spans come from three fixed patterns. The method adds spans of kind ``owned``:
long mixed tokens outside base spans whose hash, over the whole corpus, stands in
one repository and one owner only. Widely copied values (documentation examples)
stand in several and are not added. Every base value is classed likewise
(``n_live`` against ``n_copied``).

Spans count code points, end exclusive. Null text is the empty text; null
repositories or owners count as one value; repeated rows each get their result and
do not make a value look copied; an empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pairdist.session import materialise

#: The base patterns, kind by kind in the order of listing, with the
#: group that holds the value and its least length.
ASSIGN = r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{12,}"
HEX = r"[0-9a-f]{32,}"
#: What any match of ASSIGN begins with: a cheaper first look.
ASSIGN_LIKELY = r"[PpSsTtAa](?i:asswor|asswd|ecret|oken|pi_?key)"
BASE = (("assign", ASSIGN, 2, 8), ("access", ACCESS, 0, 16), ("hex", HEX, 0, 32))
#: Candidates of the method: runs of 20 or more, with a digit, a lower and an upper letter.
OWNED = r"(?<![A-Za-z0-9+/_=-])[A-Za-z0-9+/_=-]{20,}+"
MIXED = r"^(?=.*[0-9])(?=.*[a-z])(?=.*[A-Z])"

#: What a row is known by.
KEY = ["id", "print"]
SPAN = "array<struct<start:bigint,rank:int,end:bigint,value:string>>"


def matches(text: Column, pattern: str, group: int, least: int, rank: int) -> Column:
    """Spans of the leftmost non-overlapping matches whose value is long enough.

    The texts between matches give the starts: a match begins after all gaps and
    matches before it.
    """
    whole = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    value = F.regexp_extract_all(text, F.lit(pattern), F.lit(group)) if group else whole
    gaps = F.transform(F.split(text, pattern, -1), lambda x: F.length(x).cast("long"))
    parts = F.zip_with(
        F.zip_with(whole, value, lambda m, v: F.struct(F.length(m).cast("long").alias("n"), v.alias("value"))),
        F.slice(gaps, F.lit(1), F.size(whole)),
        lambda x, g: F.struct(x["n"].alias("n"), x["value"].alias("value"), g.alias("gap")),
    )
    start = F.struct(F.lit(0).cast("long").alias("at"), F.array().cast(SPAN).alias("out"))

    def step(acc: Column, x: Column) -> Column:
        begin = acc["at"] + x["gap"]
        span = F.struct(begin.alias("start"), F.lit(rank).alias("rank"), (begin + x["n"]).alias("end"), x["value"].alias("value"))
        return F.struct((begin + x["n"]).alias("at"), F.when(F.length(x["value"]) >= least, F.concat(acc["out"], F.array(span))).otherwise(acc["out"]).alias("out"))

    found = F.aggregate(parts, start, step, lambda acc: acc["out"])
    return F.when(text.rlike(pattern), found).otherwise(F.array().cast(SPAN))


def _listed(spans: Column, kinds: list[str]) -> Column:
    names = F.array(*[F.lit(k) for k in kinds])
    one = lambda s: F.concat_ws(":", F.get(names, s["rank"]), s["start"].cast("string"), s["end"].cast("string"))
    return F.array_join(F.transform(F.array_sort(spans), one), ",")


def _maybe(text: Column) -> Column:
    """Whether a text can hold a span at all. Every hex span lies in a run that OWNED finds."""
    return text.rlike(ASSIGN_LIKELY) | F.contains(text, F.lit("AKIA")) | text.rlike(OWNED)


def candidates(docs: DataFrame, repository: str = "source", owner: str = "lang") -> DataFrame:
    """Base spans and further candidates of the rows that have any, with their id and the hash of their text."""
    text = F.coalesce(F.col("text"), F.lit(""))
    held = docs.select(F.col("doc_id"), text.alias("text"), F.col(repository).alias("repository"), F.col(owner).alias("owner"))
    maybe = held.where(_maybe(F.col("text")))
    base = F.concat(*[matches(F.col("text"), p, g, n, k) for k, (_, p, g, n) in enumerate(BASE)])
    more = F.filter(matches(F.col("text"), OWNED, 0, 20, len(BASE)), lambda s: s["value"].rlike(MIXED))
    found = maybe.select(F.col("doc_id").alias("id"), F.xxhash64("text").alias("print"), "repository", "owner", base.alias("base"), more.alias("more"))
    clear = F.filter("more", lambda s: ~F.exists("base", lambda b: (s["start"] < b["end"]) & (b["start"] < s["end"])))
    return found.withColumn("more", clear).where((F.size("base") > 0) | (F.size("more") > 0))


def ownership(found: DataFrame, most_repositories: int = 1, most_owners: int = 1) -> DataFrame:
    """Every candidate value's hash with the number of distinct repositories and owners that hold it."""
    values = found.select("repository", "owner", F.explode(F.concat("base", "more")).alias("s")).select(F.xxhash64("s.value").alias("value"), "repository", "owner")
    once = values.groupBy("value", "repository", "owner").agg(F.lit(1).alias("one"))
    counted = once.groupBy("value").agg(
        F.count_distinct(F.coalesce(F.col("repository").cast("string"), F.lit(""))).alias("repositories"),
        F.count_distinct(F.coalesce(F.col("owner").cast("string"), F.lit(""))).alias("owners"),
    )
    return counted.withColumn("live", (F.col("repositories") <= most_repositories) & (F.col("owners") <= most_owners))


def _judged(docs: DataFrame, repository: str, owner: str) -> DataFrame:
    """``docs`` with a struct ``_secret_scan`` of base_spans, owned_spans, n_live and n_copied."""
    found = materialise(candidates(docs, repository, owner), "secret-candidates")
    each = found.groupBy(*KEY).agg(F.first("base").alias("base"), F.first("more").alias("more"))
    spans = each.select(*KEY, F.explode(F.concat("base", "more")).alias("s"))
    base = F.col("s.rank") < len(BASE)
    judged = (
        spans.withColumn("value", F.xxhash64("s.value"))
        .join(ownership(found), "value")
        .groupBy(*KEY)
        .agg(
            F.collect_list(F.when(base, F.col("s"))).alias("base_spans"),
            F.collect_list(F.when(~base & F.col("live"), F.col("s"))).alias("owned_spans"),
            F.count_if(base & F.col("live")).alias("n_live"),
            F.count_if(base & ~F.col("live")).alias("n_copied"),
        )
    )
    judged = judged.select(F.col("id").alias("_secret_id"), F.col("print").alias("_secret_print"), F.struct("base_spans", "owned_spans", "n_live", "n_copied").alias("_secret_scan"))
    none, zero = F.array().cast(SPAN), F.lit(0).cast("long")
    empty = F.struct(none.alias("base_spans"), none.alias("owned_spans"), zero.alias("n_live"), zero.alias("n_copied"))
    # Only rows whose text can hold a span meet the table of spans; the others stay where they are.
    text = F.coalesce(F.col("text"), F.lit(""))
    some = docs.where(_maybe(text)).withColumn("_secret_text", F.xxhash64(text))
    joined = some.join(judged, F.col("doc_id").eqNullSafe(F.col("_secret_id")) & (F.col("_secret_text") == F.col("_secret_print")), "left")
    joined = joined.drop("_secret_text", "_secret_id", "_secret_print").withColumn("_secret_scan", F.coalesce("_secret_scan", empty))
    return joined.unionByName(docs.where(~_maybe(text)).withColumn("_secret_scan", empty))


def scan(docs: DataFrame, repository: str = "source", owner: str = "lang") -> DataFrame:
    """doc_id, text, base_spans, owned_spans, n_live and n_copied of every row.

    The rows with candidates, few of all, are written once and read three times; the
    others keep empty lists.
    """
    return _judged(docs, repository, owner).select("doc_id", "text", "_secret_scan.*")


def digest(docs: DataFrame, repository: str = "source", owner: str = "lang") -> DataFrame:
    """The contract's columns of every row."""
    kinds = [k for k, *_ in BASE] + ["owned"]
    slim = scan(docs, repository, owner)
    number = lambda k: F.size(F.filter("base_spans", lambda s: s["rank"] == k)).cast("long")
    return slim.select(
        "doc_id",
        *[number(k).alias(f"n_{kind}") for k, (kind, *_) in enumerate(BASE)],
        F.sha2(_listed(F.col("base_spans"), kinds).cast("binary"), 256).alias("base_sha256"),
        _listed(F.concat("base_spans", "owned_spans"), kinds).alias("spans"),
        F.col("n_live").cast("long").alias("n_live"),
        F.col("n_copied").cast("long").alias("n_copied"),
    )


def redact(docs: DataFrame, mark: str = "[SECRET]") -> DataFrame:
    """``docs`` with the text of every span replaced; spans that overlap are merged first."""
    columns = docs.columns
    judged = _judged(docs, "source", "lang")
    spans = F.array_sort(F.concat("_secret_scan.base_spans", "_secret_scan.owned_spans"))
    text = F.coalesce(F.col("text"), F.lit(""))
    start = F.struct(F.lit(0).cast("long").alias("at"), F.lit("").alias("out"))

    def step(acc: Column, s: Column) -> Column:
        gap = F.substring(text, (acc["at"] + 1).cast("int"), F.greatest(s["start"] - acc["at"], F.lit(0)).cast("int"))
        out = F.when(s["start"] >= acc["at"], F.concat(acc["out"], gap, F.lit(mark))).otherwise(acc["out"])
        return F.struct(F.greatest(acc["at"], s["end"]).alias("at"), out.alias("out"))

    rest = lambda acc: F.concat(acc["out"], F.substring(text, (acc["at"] + 1).cast("int"), F.lit(2147483647)))
    clean = F.when(F.size(spans) > 0, F.aggregate(spans, start, step, rest)).otherwise(F.col("text"))
    out = judged.withColumn("text", clean)
    if "n_chars" in columns:
        out = out.withColumn("n_chars", F.length(F.coalesce(F.col("text"), F.lit(""))).cast(docs.schema["n_chars"].dataType))
    return out.select(*columns)
