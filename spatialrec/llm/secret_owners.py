"""Secret scan with corpus-wide ownership frequencies, in built-in functions only.

Base spans come from three patterns. Beside them, long tokens with a letter and a digit
are candidates; the hashes of all candidate values are counted by the distinct owners
(`source`) and repositories (`source`, `lang`) that hold them. A candidate outside of the
base spans whose value belongs to one owner looks live and is added as kind `live`; a
value that several owners share is a widely copied example.

Positions follow from the lengths of the pieces between matches (split) and of the
matches, in code points, so no text leaves its row. They are running sums, taken in chunks of an array, so
a text of very many matches costs in proportion to them. What is written and shuffled are hashes of
values, never the values.

Cases: a null text is empty; a null source or lang is an owner of its own; repeated rows
are scanned each, but count once for ownership; a null doc_id is kept; a table without a source or
lang column is one of unnamed owners; extra columns are ignored (passed through by redact); an
empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.store import materialize as checkpointed

# The patterns of the contract. Greedy runs of one class are whole runs,
# so the least lengths of `access` and `hex` can stand in the pattern itself.
ASSIGN = r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{16,}"
HEX = r"[0-9a-f]{24,}"
LONG = r"[A-Za-z0-9+_-]{20,}"
KINDS = ("assign", "access", "hex", "live")
_SPAN = "array<struct<start:int,kind:int,end:int,hash:bigint>>"
CHUNK = 1024  # of the arrays that running sums are taken over


def running(values: Column, zero: Column, merge) -> Column:
    """What comes before each element: merge of all elements ahead of it, beginning with zero.

    Chunks are merged first, then the chunks' totals, then each chunk from its own start: appending one by one
    to a whole array would cost the square of its length.
    """
    of = F.array(zero)
    starts = F.sequence(F.lit(0), F.floor((F.size(values) - 1) / CHUNK).cast("int"))

    def before(part: Column, start: Column) -> Column:
        return F.aggregate(part, F.struct(start.alias("at"), F.slice(of, 1, 0).alias("out")), lambda acc, v: F.struct(merge(acc["at"], v).alias("at"), F.concat(acc["out"], F.array(acc["at"])).alias("out")), lambda acc: acc["out"])

    part = lambda c: F.slice(values, c * CHUNK + 1, CHUNK)
    heads = before(F.transform(starts, lambda c: F.aggregate(part(c), zero, merge)), zero)
    return F.when(F.size(values) > 0, F.flatten(F.transform(F.arrays_zip(starts.alias("c"), heads.alias("head")), lambda x: before(part(x["c"]), x["head"])))).otherwise(F.slice(of, 1, 0))


def spans(text: Column, pattern: str, kind: int, group: int = 0, keep=None) -> Column:
    """All leftmost matches as (start, kind, end, hash of the value), in code points; keep: a test of the value."""
    found, between = F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), F.split(text, pattern, -1)
    value = F.regexp_extract_all(text, F.lit(pattern), F.lit(group)) if group else found
    long = F.transform(found, F.length)
    rows = F.arrays_zip(F.slice(F.transform(between, F.length), 1, F.size(between) - 1).alias("gap"), long.alias("long"), value.alias("value"))
    ahead = running(F.transform(rows, lambda r: r["gap"] + r["long"]), F.lit(0), lambda at, v: at + v)
    rows = F.arrays_zip(rows.alias("r"), ahead.alias("at"))
    kept = F.filter(rows, lambda x: keep(x["r"]["value"])) if keep else rows
    out = F.transform(kept, lambda x: F.struct((x["at"] + x["r"]["gap"]).alias("start"), F.lit(kind).alias("kind"), (x["at"] + x["r"]["gap"] + x["r"]["long"]).alias("end"), F.xxhash64(x["r"]["value"]).alias("hash")))
    return F.when(text.rlike(pattern), out).otherwise(F.array().cast(_SPAN))


def free_of(base: Column, long: Column) -> Column:
    """Spans of `long` that overlap none of `base`: one pass over both in order.

    Of the base spans that begin before or with a long one the furthest end counts; of those that begin
    inside it, the next span in order is one, as long ones do not overlap each other.
    """
    both = F.sort_array(F.concat(base, long))
    ends = running(F.transform(both, lambda s: F.when(s["kind"] < 3, s["end"]).otherwise(0)), F.lit(0), lambda at, v: F.greatest(at, v))
    rows = F.arrays_zip(both.alias("s"), ends.alias("reach"), F.slice(both, 2, F.greatest(F.size(both), F.lit(1))).alias("next"))
    hit = lambda x: (x["reach"] > x["s"]["start"]) | F.coalesce((x["next"]["kind"] < 3) & (x["next"]["start"] < x["s"]["end"]), F.lit(False))
    alone = F.transform(F.filter(rows, lambda x: (x["s"]["kind"] == 3) & ~hit(x)), lambda x: x["s"])
    return F.when((F.size(base) == 0) | (F.size(long) == 0), long).otherwise(alone)


def _named(docs: DataFrame, name: str) -> Column:
    return F.coalesce(F.col(name).cast("string"), F.lit("")) if name in docs.columns else F.lit("")


def candidates(docs: DataFrame) -> DataFrame:
    """Each row with its base spans, its other long tokens, and a row id."""
    text = F.coalesce(F.col("text"), F.lit(""))
    got = docs.withColumn("_text", text).select(
        F.col("doc_id").cast("long").alias("doc_id"),
        F.xxhash64("_text").alias("hash"),
        _named(docs, "source").alias("owner"),
        _named(docs, "lang").alias("lang"),
        spans(F.col("_text"), ASSIGN, 0, 1, lambda v: F.length(v) >= 6).alias("assign"),
        spans(F.col("_text"), ACCESS, 1).alias("access"),
        spans(F.col("_text"), HEX, 2).alias("hex"),
        spans(F.col("_text"), LONG, 3, 0, lambda v: v.rlike("[0-9]") & v.rlike("[A-Za-z]")).alias("long"),
    )
    base = F.sort_array(F.concat("assign", "access", "hex"))
    got = got.withColumn("base", F.when(F.size("assign") + F.size("access") + F.size("hex") > 0, base).otherwise(F.array().cast(_SPAN)))
    return got.select(
        F.monotonically_increasing_id().alias("row"), "doc_id", "hash", "owner", "lang", "base", free_of(F.col("base"), F.col("long")).alias("long"),
        *[F.size(k).cast("long").alias(f"n_{k}") for k in KINDS[:3]],
    )


def ownership(found: DataFrame) -> DataFrame:
    """(value hash, n_owners, n_repos) over the whole corpus."""
    values = F.array_distinct(F.transform(F.concat("base", "long"), lambda s: s["hash"]))
    once = found.where((F.size("base") > 0) | (F.size("long") > 0)).select("owner", "lang", F.explode(values).alias("hash")).distinct()
    once = once.groupBy("hash", "owner").agg(F.count(F.lit(1)).alias("repos"))
    return once.groupBy("hash").agg(F.count(F.lit(1)).alias("n_owners"), F.sum("repos").alias("n_repos"))


def _joined(all_spans: Column) -> Column:
    name = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(all_spans, lambda s: F.concat_ws(":", name[s["kind"]], s["start"].cast("string"), s["end"].cast("string"))), ",")


def scan(docs: DataFrame) -> DataFrame:
    """Per row: doc_id, base counts and digest, all spans, and what the frequencies say."""
    found = checkpointed(candidates(docs))
    known = ownership(found)
    every = F.transform(F.concat("base", "long"), lambda s: F.struct(s.alias("span"), (s["kind"] == 3).alias("free")))
    held = found.where((F.size("base") > 0) | (F.size("long") > 0)).select("row", F.explode(every).alias("x")).select("row", "x.span", "x.free", F.col("x.span.hash").alias("hash"))
    told = held.join(known, "hash").groupBy("row").agg(
        F.collect_list(F.when(F.col("free") & (F.col("n_owners") == 1), F.col("span"))).alias("live"),
        F.sum(F.when(F.col("n_owners") == 1, 1).otherwise(0)).alias("n_live"),
        F.sum(F.when(F.col("n_owners") > 1, 1).otherwise(0)).alias("n_copied"),
        F.max("n_repos").alias("most_repos"),
    )
    none = F.array().cast(_SPAN)
    out = found.join(told, "row", "left").withColumn("all", F.sort_array(F.concat("base", F.coalesce("live", none))))
    return out.select(
        "row", "doc_id", "hash", *[f"n_{k}" for k in KINDS[:3]],
        F.sha2(_joined(F.col("base")).cast("binary"), 256).alias("base_sha256"),
        _joined(F.col("all")).alias("spans"),
        *[F.coalesce(c, F.lit(0)).cast("long").alias(c) for c in ("n_live", "n_copied", "most_repos")],
        F.transform("all", lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end"))).alias("all"),
    )


def redact(docs: DataFrame, mask: str = "[redacted]") -> DataFrame:
    """The documents with every span masked and all other columns as they were.

    Rows find their spans by doc_id and a hash of the text; n_chars follows the new text.
    Columns of any name pass through: those added here take names that the rows lack.
    """
    free = "_"
    while any(c.lower().startswith(free) for c in docs.columns):
        free += "_"
    id_, hash_, all_, text_ = (free + c for c in ("id", "hash", "all", "text"))
    found = scan(docs).where(F.size("all") > 0).select(F.col("doc_id").alias(id_), F.col("hash").alias(hash_), F.col("all").alias(all_))
    found = found.groupBy(id_, hash_).agg(F.min(all_).alias(all_))
    text_hash = F.xxhash64(F.coalesce(docs["text"], F.lit("")))
    hit = docs.join(found, docs["doc_id"].cast("long").eqNullSafe(found[id_]) & (text_hash == found[hash_]), "left")
    pieces = F.aggregate(
        all_,
        F.struct(F.lit(0).alias("at"), F.lit("").alias("out")),
        lambda acc, s: F.struct(
            F.greatest(acc["at"], s["end"]).alias("at"),
            F.when(s["start"] >= acc["at"], F.concat(acc["out"], F.substring(F.col("text"), acc["at"] + 1, s["start"] - acc["at"]), F.lit(mask))).otherwise(acc["out"]).alias("out"),
        ),
        lambda acc: F.concat(acc["out"], F.substring(F.col("text"), acc["at"] + 1, F.length("text"))),
    )
    clean = F.col(all_).isNull()
    out = hit.withColumn(text_, F.when(clean, F.col("text")).otherwise(pieces))
    new = {"text": F.col(text_)}
    if "n_chars" in docs.columns:
        new["n_chars"] = F.when(clean, F.col("n_chars")).otherwise(F.length(text_)).cast(docs.schema["n_chars"].dataType)
    return out.select(*[new.get(c, F.col(f"`{c}`")).alias(c) for c in docs.columns])


def op2_secret_owners(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "source", "lang")
    return scan(docs).drop("row", "hash", "all")


def _sql_spans(pattern: str, kind: int, group: int = 0, keep: str = "true") -> str:
    quoted = pattern.replace("'", "''")
    return f"""list_filter(list_transform(range(1, len(regexp_extract_all(t, '{quoted}')) + 1), lambda i: {{
        's': coalesce(list_sum(list_transform(regexp_split_to_array(t, '{quoted}')[1:i], lambda x: length(x))), 0)::BIGINT
           + coalesce(list_sum(list_transform(regexp_extract_all(t, '{quoted}')[1:i-1], lambda x: length(x))), 0)::BIGINT,
        'k': {kind},
        'n': length(regexp_extract_all(t, '{quoted}')[i]),
        'v': regexp_extract_all(t, '{quoted}', {group})[i]}}), lambda s: {keep})"""


_NAMES = "['assign', 'access', 'hex', 'live']"
ORACLE = f"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, coalesce(text, '') AS t, coalesce(source, '') AS owner, coalesce(lang, '') AS lang FROM documents),
s AS (SELECT r, doc_id, owner, lang,
    CASE WHEN regexp_matches(t, '{ASSIGN.replace("'", "''")}') THEN {_sql_spans(ASSIGN, 0, 1, "length(s.v) >= 6")} ELSE [] END AS a,
    CASE WHEN regexp_matches(t, '{ACCESS}') THEN {_sql_spans(ACCESS, 1)} ELSE [] END AS c,
    CASE WHEN regexp_matches(t, '{HEX}') THEN {_sql_spans(HEX, 2)} ELSE [] END AS h,
    CASE WHEN regexp_matches(t, '{LONG}') THEN {_sql_spans(LONG, 3, 0, "regexp_matches(s.v, '[0-9]') AND regexp_matches(s.v, '[A-Za-z]')")} ELSE [] END AS l
  FROM d),
b AS (SELECT *, list_sort(list_concat(list_concat(a, c), h)) AS base FROM s),
f AS (SELECT *, list_filter(l, lambda x: len(list_filter(base, lambda y: y.s < x.s + x.n AND x.s < y.s + y.n)) = 0) AS free FROM b),
e AS (SELECT r, owner, lang, unnest(list_concat(list_transform(base, lambda x: {{'s': x.s, 'k': x.k, 'n': x.n, 'v': x.v, 'free': false}}), list_transform(free, lambda x: {{'s': x.s, 'k': x.k, 'n': x.n, 'v': x.v, 'free': true}}))) AS x FROM f),
o AS (SELECT x.v AS v, count(DISTINCT owner) AS owners, count(DISTINCT (owner, lang)) AS repos FROM e GROUP BY x.v),
g AS (SELECT r, list({{'s': x.s, 'k': x.k, 'n': x.n, 'v': x.v}}) FILTER (WHERE x.free AND owners = 1) AS live,
    count(*) FILTER (WHERE owners = 1) AS n_live, count(*) FILTER (WHERE owners > 1) AS n_copied, max(repos) AS most_repos
  FROM e JOIN o ON e.x.v = o.v GROUP BY r)
SELECT doc_id, len(a)::BIGINT AS n_assign, len(c)::BIGINT AS n_access, len(h)::BIGINT AS n_hex,
  sha256(array_to_string(list_transform(base, lambda x: {_NAMES}[x.k + 1] || ':' || x.s || ':' || (x.s + x.n)), ',')) AS base_sha256,
  array_to_string(list_transform(list_sort(list_concat(base, coalesce(live, []))), lambda x: {_NAMES}[x.k + 1] || ':' || x.s || ':' || (x.s + x.n)), ',') AS spans,
  coalesce(n_live, 0)::BIGINT AS n_live, coalesce(n_copied, 0)::BIGINT AS n_copied, coalesce(most_repos, 0)::BIGINT AS most_repos
FROM f LEFT JOIN g USING (r)
"""
