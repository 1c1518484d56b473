"""Secret scanning with corpus-wide ownership frequency.

Base patterns give spans of three kinds. Besides, every long mixed token is a candidate. The
hash of each candidate value is aggregated over the corpus by distinct repositories (documents)
and distinct owners (sources): a value that many owners hold is a copied example, one that a
single owner or two hold is a credential if a base pattern found it or if it looks live. A token
that looks live adds a span of kind ``owned`` where no base span covers it.

Only DataFrame functions are used. Positions come from cutting the text at the matches: the
lengths of pieces and matches add up to offsets in code points. Counting owners is two partial
aggregations; the verdicts join back to the candidates on the hash, a join that adaptive
execution splits where a value is very common. Texts take part in no shuffle.

Defined results: a null text counts as empty; no spans give an empty string and its digest; a
null source is an owner of its own; repeated rows are scanned and returned each.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from strata_time.llm.common import durable, table

ASSIGN = r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{16,}"
HEX = r"[0-9a-f]{24,}"
#: Runs that may be credentials; the look-behind saves trying a run again from its middle.
TOKEN = r"(?<![A-Za-z0-9+/_=-])[A-Za-z0-9+/_=-]{20,}+"
KINDS = ("assign", "access", "hex", "owned")


@dataclass(frozen=True)
class Ownership:
    """A value is an example from ``example_owners`` owners on; a token that looks live has at least
    ``least_digits`` digits, ``least_letters`` letters and ``least_distinct`` distinct characters."""

    example_owners: int = 3
    least_digits: int = 4
    least_letters: int = 3
    least_distinct: int = 8


def _spans(text: Column, pattern: str, rank: int, value: Column | None = None, value_group: int = 0, least: int = 0) -> Column:
    """array<struct<start, rank, end, value>> of the matches of ``pattern``, in text order."""
    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    values = found if value_group == 0 else F.regexp_extract_all(text, F.lit(pattern), F.lit(value_group))
    gaps = F.split(text, pattern, -1)
    zero = F.struct(F.lit(0).alias("pos"), F.array().cast("array<int>").alias("starts"))
    starts = F.aggregate(
        F.arrays_zip(found.alias("m"), F.slice(gaps, 1, F.size(found)).alias("g")),
        zero,
        lambda acc, x: F.struct(
            (acc["pos"] + F.length(x["g"]) + F.length(x["m"])).alias("pos"),
            F.concat(acc["starts"], F.array(acc["pos"] + F.length(x["g"]))).alias("starts"),
        ),
        lambda acc: acc["starts"],
    )
    rows = F.transform(
        F.arrays_zip(starts.alias("s"), found.alias("m"), values.alias("v")),
        lambda x: F.struct(x["s"].alias("start"), F.lit(rank).alias("rank"), (x["s"] + F.length(x["m"])).alias("end"), x["v"].alias("value")),
    )
    kept = F.filter(rows, lambda x: F.length(x["value"]) >= least) if least else rows
    none = F.array().cast("array<struct<start:int,rank:int,end:int,value:string>>")
    return F.when(text.rlike(pattern), kept).otherwise(none)


def _listed(spans: Column) -> Column:
    """kind:start:end by start, then kind, joined by commas."""
    names = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(F.array_sort(spans), lambda x: F.concat_ws(":", F.element_at(names, x["rank"] + 1), x["start"].cast("string"), x["end"].cast("string"))), ",")


def scan(docs: DataFrame, o: Ownership = Ownership()) -> DataFrame:
    """docs (doc_id, text, source) -> one row each: doc_id, mark, row_id, base, live, owned, counts.

    ``base``, ``live`` and ``owned`` are arrays of spans: those of the base patterns, those whose
    value is owner-specific (tokens must also look live), and the added ones among the latter.
    """
    text = F.coalesce(F.col("text"), F.lit(""))
    spans = docs.select("doc_id", F.xxhash64("text").alias("mark"), F.coalesce(F.col("source"), F.lit("")).alias("owner"), F.monotonically_increasing_id().alias("row_id"), text.alias("text")).select(
        "doc_id", "mark", "owner", "row_id",
        F.concat(_spans(F.col("text"), ASSIGN, 0, value_group=2, least=6), _spans(F.col("text"), ACCESS, 1), _spans(F.col("text"), HEX, 2)).alias("base"),
        _spans(F.col("text"), TOKEN, 3).alias("tokens"),
    )
    apart = F.filter("tokens", lambda t: ~F.exists("base", lambda b: (b["start"] < t["end"]) & (t["start"] < b["end"])))
    # What a base pattern found says itself that it is a credential; only bare tokens must look like one.
    with_hash = lambda xs, live: F.transform(xs, lambda x: F.struct(x["start"], x["rank"], x["end"], F.md5(x["value"]).alias("hash"), live(x["value"]).alias("live")))
    found = durable(spans.select("doc_id", "mark", "owner", "row_id", with_hash(F.col("base"), lambda v: v.isNotNull()).alias("base"), with_hash(apart, lambda v: _live_looking(v, o)).alias("extra")))

    held = found.select("row_id", "owner", F.explode(F.concat("base", "extra")).alias("x")).select("row_id", "owner", "x.*")
    by_owner = held.select("hash", "owner", "row_id").distinct().groupBy("hash", "owner").agg(F.count("*").alias("repos"))
    owners = by_owner.groupBy("hash").agg(F.count("*").alias("n_owners"), F.sum("repos").alias("n_repos"))
    judged = (
        held.join(owners, "hash")
        .groupBy("row_id")
        .agg(
            F.collect_list(F.when(F.col("live") & (F.col("n_owners") < o.example_owners), F.struct("start", "rank", "end"))).alias("live"),
            F.count(F.when(F.col("n_owners") >= o.example_owners, 1)).alias("n_example"),
            F.max("n_owners").alias("most_owners"),
            F.max("n_repos").alias("most_repos"),
        )
    )
    plain = lambda xs: F.transform(xs, lambda x: F.struct(x["start"], x["rank"], x["end"]))
    none = F.array().cast("array<struct<start:int,rank:int,end:int>>")
    live = F.coalesce(F.col("live"), none)
    return found.join(judged, "row_id", "left").select(
        "doc_id", "mark", "row_id", plain(F.col("base")).alias("base"), live.alias("live"),
        F.filter(live, lambda x: x["rank"] == 3).alias("owned"),
        F.coalesce("n_example", F.lit(0)).cast("long").alias("n_example"),
        F.coalesce("most_owners", F.lit(0)).cast("long").alias("most_owners"),
        F.coalesce("most_repos", F.lit(0)).cast("long").alias("most_repos"),
    )


def _live_looking(value: Column, o: Ownership) -> Column:
    return (
        (F.length(F.regexp_replace(value, "[^0-9]", "")) >= o.least_digits)
        & (F.length(F.regexp_replace(value, "[^A-Za-z]", "")) >= o.least_letters)
        & (F.size(F.array_distinct(F.split(value, ""))) >= o.least_distinct)
    )


def redact(docs: DataFrame, o: Ownership = Ownership(), mark: str = "[SECRET]") -> DataFrame:
    """docs with the columns of documents -> the same rows; live spans are replaced by ``mark``."""
    # Rows of one id and one text have the same spans, so those two identify a row well enough.
    spans = scan(docs.select("doc_id", "text", "source"), o).where(F.size("live") > 0).select(F.col("doc_id").alias("_id"), F.col("mark").alias("_mark"), F.array_sort("live").alias("_live"))
    spans = spans.dropDuplicates(["_id", "_mark"])
    # Spans of two kinds may overlap: what is kept lies between the furthest end so far and the next start.
    walk = F.aggregate(
        "_live",
        F.struct(F.lit(0).alias("at"), F.lit("").alias("out")),
        lambda acc, x: F.struct(
            F.greatest(acc["at"], x["end"]).alias("at"),
            F.when(x["start"] >= acc["at"], F.concat(acc["out"], F.substring(F.col("text"), acc["at"] + 1, x["start"] - acc["at"]), F.lit(mark))).otherwise(acc["out"]).alias("out"),
        ),
        lambda acc: F.concat(acc["out"], F.substring(F.col("text"), acc["at"] + 1, F.length("text"))),
    )
    joined = docs.join(spans, F.col("doc_id").eqNullSafe(F.col("_id")) & (F.xxhash64("text") == F.col("_mark")), "left").withColumn("text", F.when(F.col("_live").isNull(), F.col("text")).otherwise(walk))
    if "n_chars" in docs.columns:
        joined = joined.withColumn("n_chars", F.when(F.col("_live").isNull(), F.col("n_chars")).otherwise(F.length("text").cast("long")))
    return joined.select(*docs.columns)


def op4_secret_ownership(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = scan(table(spark, sf_dir, "documents").select("doc_id", "text", "source"))
    number = lambda rank: F.size(F.filter("base", lambda x: x["rank"] == rank)).cast("long")
    return found.select(
        "doc_id", number(0).alias("n_assign"), number(1).alias("n_access"), number(2).alias("n_hex"),
        F.sha2(_listed(F.col("base")), 256).alias("base_sha256"),
        _listed(F.concat("base", "owned")).alias("spans"),
        F.size("live").cast("long").alias("n_live"), "n_example", "most_owners", "most_repos",
    )


def oracle() -> str:
    either = lambda w: "".join(f"[{c.upper()}{c}]" if c.isalpha() else c for c in w)
    word = f"(?:{either('password')}|{either('passwd')}|{either('secret')}|{either('token')}|{either('api')}_?{either('key')})"
    assign = word + r"""["'']?\x20*[:=]\x20*["'']?([A-Za-z0-9+/_.=-]+)"""
    token = "[A-Za-z0-9+/_=-]{20,}"

    def spans(pattern: str, rank: int, group: int, least: int) -> str:
        m, g, v = f"regexp_extract_all(text, '{pattern}', 0)", f"string_split_regex(text, '{pattern}')", f"regexp_extract_all(text, '{pattern}', {group})"
        start = "(list_sum([length(x) for x in g[1:i]]) + coalesce(list_sum([length(x) for x in m[1:i-1]]), 0))::INT"
        return f"""SELECT row_id, {{'start': {start}, 'rank': {rank}, 'end': ({start} + length(m[i]))::INT, 'value': v[i]}} s
          FROM (SELECT row_id, {m} m, {g} g, {v} v, unnest(range(1, len({m}) + 1)) i FROM docs) WHERE length(v[i]) >= {least}"""

    return f"""
    WITH docs AS MATERIALIZED (SELECT row_number() OVER () row_id, doc_id, coalesce(text, '') text, coalesce(source, '') AS owner_ FROM documents),
    base AS MATERIALIZED ({spans(assign, 0, 1, 6)} UNION ALL {spans(ACCESS, 1, 0, 1)} UNION ALL {spans(HEX, 2, 0, 1)}),
    extra AS (SELECT * FROM ({spans(token, 3, 0, 1)}) t WHERE NOT EXISTS (SELECT 1 FROM base b WHERE b.row_id = t.row_id AND b.s['start'] < t.s['end'] AND t.s['start'] < b.s['end'])),
    held AS (SELECT row_id, s, md5(s['value']) h, length(regexp_replace(s['value'], '[^0-9]', '', 'g')) >= 4 AND length(regexp_replace(s['value'], '[^A-Za-z]', '', 'g')) >= 3
        AND len(list_distinct(string_split(s['value'], ''))) >= 8 live FROM (SELECT * FROM base UNION ALL SELECT * FROM extra)),
    owners AS (SELECT h, count(DISTINCT owner_) n_owners, count(DISTINCT row_id) n_repos FROM held JOIN docs USING (row_id) GROUP BY h),
    judged AS (SELECT *, live AND n_owners < 3 AS is_live FROM held JOIN owners USING (h)),
    out AS (SELECT row_id, count(*) FILTER (s['rank'] = 0) n_assign, count(*) FILTER (s['rank'] = 1) n_access, count(*) FILTER (s['rank'] = 2) n_hex,
        string_agg(name, ',' ORDER BY s['start'], s['rank']) FILTER (s['rank'] < 3) b, string_agg(name, ',' ORDER BY s['start'], s['rank']) FILTER (s['rank'] < 3 OR is_live) spans,
        count(*) FILTER (is_live) n_live, count(*) FILTER (n_owners >= 3) n_example, max(n_owners) most_owners, max(n_repos) most_repos
      FROM (SELECT *, (['assign', 'access', 'hex', 'owned'])[s['rank'] + 1] || ':' || s['start'] || ':' || s['end'] AS name FROM judged) GROUP BY row_id)
    SELECT doc_id, coalesce(n_assign, 0) n_assign, coalesce(n_access, 0) n_access, coalesce(n_hex, 0) n_hex, sha256(coalesce(b, '')) base_sha256, coalesce(spans, '') spans,
      coalesce(n_live, 0) n_live, coalesce(n_example, 0) n_example, coalesce(most_owners, 0) most_owners, coalesce(most_repos, 0) most_repos
    FROM docs LEFT JOIN out USING (row_id)"""
