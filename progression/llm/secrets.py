"""Secret scan with corpus-wide ownership frequency (DataFrame functions only).

Candidates are found by pattern in every whole text. Their value hashes are
then counted by distinct repositories and owners over the corpus: a value that
several owners carry is a copied example, one that a single owner carries and
that looks random is live-looking and gets a span of its own.

Defined cases: null text counts as empty; null owner or repository counts as
one unknown owner or repository; repeated rows are scanned one by one but
count once in the frequencies; an empty table gives an empty result. Spans
are code points, end exclusive. A very long text takes about a hundred bytes
for each of its matches.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from progression.llm.shared import let, materialise, table


def _any_case(word: str) -> str:
    return "".join(f"[{c.upper()}{c}]" if c.isalpha() else c for c in word)


#: Kinds in their order, pattern, group of the value, least length of the value.
_NAMES = "|".join(_any_case(w) for w in ("password", "passwd", "secret", "token")) + "|" + _any_case("api") + "_?" + _any_case("key")
KINDS = (
    ("assign", f"({_NAMES})[\"']?\\x20*[:=]\\x20*[\"']?([A-Za-z0-9+/_.=-]+)", 2, 12),
    ("access", "AKIA[A-Z0-9]+", 0, 18),
    ("hex", "[0-9a-f]+", 0, 16),
)
#: Runs below the least length are dropped anyway; asking for it in the pattern spares their extraction.
_SCAN = {"assign": KINDS[0][1], "access": "AKIA[A-Z0-9]{14,}", "hex": "[0-9a-f]{16,}"}
#: A value is copied if more owners or more repositories than these carry it; live if it has at least so many bits of entropy a character.
MAX_OWNERS, MAX_REPOS, LEAST_BITS = 1, 3, 3.0
#: Words that mark a value as a placeholder.
PLACEHOLDER = "(?i)example|sample|dummy|changeme|placeholder|your|test|x{4,}|0{6,}|1234567"
_BLOCK = 256
_SPAN = "array<struct<start:int,rank:int,kind:string,end:int,vstart:int,value:string>>"


def _ends(lengths: Column) -> Column:
    """Running sums of an array, block by block: no step touches more than one block and the block totals."""
    total = lambda a: F.aggregate(a, F.lit(0), lambda x, y: x + y)

    def within(parts: Column) -> Column:
        before = F.transform(parts, lambda x, b: total(F.slice(parts, F.lit(1), b)))
        return let(before, lambda base: F.transform(lengths, lambda x, i: F.get(base, (i / _BLOCK).cast("int")) + total(F.slice(lengths, (i / _BLOCK).cast("int") * _BLOCK + 1, i % _BLOCK + 1))))

    blocks = F.transform(F.sequence(F.lit(0), F.floor((F.size(lengths) - 1) / _BLOCK).cast("int")), lambda b: total(F.slice(lengths, b * _BLOCK + 1, F.lit(_BLOCK))))
    return let(blocks, within)


def _spans(text: Column, kind: str, rank: int, group: int, least: int) -> Column:
    """Matches of one kind as structs, in order; those with too short a value left out."""
    pattern = F.lit(_SCAN[kind])

    def build(both: Column) -> Column:
        pieces, found, values = both["pieces"], both["found"], both["values"]
        lengths = F.zip_with(F.slice(pieces, F.lit(1), F.size(found)), found, lambda p, m: F.length(p) + F.length(m))
        return let(
            lengths,
            lambda n: let(
                _ends(n),
                lambda ends: F.filter(
                    F.transform(
                        found,
                        lambda m, i: F.struct(
                            (F.get(ends, i) - F.length(m)).alias("start"),
                            F.lit(rank).alias("rank"),
                            F.lit(kind).alias("kind"),
                            F.get(ends, i).alias("end"),
                            (F.get(ends, i) - F.length(F.get(values, i))).alias("vstart"),
                            F.get(values, i).alias("value"),
                        ),
                    ),
                    lambda s: F.length(s["value"]) >= least,
                ),
            ),
        )

    parts = F.struct(F.split(text, _SCAN[kind], -1).alias("pieces"), F.regexp_extract_all(text, pattern, F.lit(0)).alias("found"), F.regexp_extract_all(text, pattern, F.lit(group)).alias("values"))
    return F.when(text.rlike(_SCAN[kind]), let(parts, build)).otherwise(F.array().cast(_SPAN)).cast(_SPAN)


def joined(spans: Column) -> Column:
    """``kind:start:end`` of ordered spans, comma-joined."""
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"], s["end"])), ",")


def find_candidates(docs: DataFrame, text: str = "text") -> DataFrame:
    """``docs`` with ``candidates``: spans of all kinds ordered by start, then kind; one pass, no shuffle."""
    body = F.coalesce(F.col(text), F.lit(""))
    each = [_spans(body, kind, rank, group, least) for rank, (kind, _, group, least) in enumerate(KINDS)]
    return docs.withColumn("candidates", F.sort_array(F.concat(*each)))


def ownership(values: DataFrame) -> DataFrame:
    """``(vhash, owner, repo)`` rows to distinct owners and repositories of each hash, pre-aggregated twice."""
    once = values.groupBy("vhash", "owner", "repo").agg(F.count("*").alias("n"))
    owners = once.groupBy("vhash", "owner").agg(F.count("*").alias("repos"), F.sum("n").alias("n"))
    return owners.groupBy("vhash").agg(F.count("*").alias("n_owners"), F.sum("repos").alias("n_repos"), F.sum("n").alias("n_uses"))


def entropy(value: Column) -> Column:
    """Bits of entropy a character of a string that is not empty."""
    counted = lambda c: F.aggregate(F.array_distinct(c), F.lit(0.0), lambda total, x: total + let(F.size(F.filter(c, lambda y: y == x)).cast("double"), lambda n: n * F.log2(n)))
    return let(F.split(value, ""), lambda c: F.round(F.log2(F.size(c).cast("double")) - counted(c) / F.size(c), 6))


def scan(docs: DataFrame, text: str = "text", owner: str = "source", repo: str = "lang", max_owners: int = MAX_OWNERS, max_repos: int = MAX_REPOS) -> DataFrame:
    """Per row: ``candidates`` with their corpus frequency and class.

    A repository is an (owner, ``repo``) pair. Class ``copied`` is carried by
    more than ``max_owners`` owners or ``max_repos`` repositories, ``live`` by
    fewer and looks random (letters and digits, no word of a placeholder,
    ``LEAST_BITS`` of entropy a character), ``weak`` is the rest. Input columns other than ``text`` are kept.
    """
    keep = [c for c in docs.columns if c not in (text, "candidates", "_owner", "_repo", "_row")]
    unknown = lambda c: F.coalesce(F.col(c).cast("string"), F.lit("\0"))
    found = find_candidates(docs, text).select(*keep, "candidates", unknown(owner).alias("_owner"), F.concat_ws("\1", unknown(owner), unknown(repo)).alias("_repo"), F.monotonically_increasing_id().alias("_row"))
    found = materialise(found, "secrets")
    rows = found.select("_row", "_owner", "_repo", F.explode("candidates").alias("c"))
    rows = rows.select("_row", "_owner", "_repo", "c", F.sha2(F.col("c.value"), 256).alias("vhash"))
    counted = ownership(rows.select("vhash", F.col("_owner").alias("owner"), F.col("_repo").alias("repo")))
    value = F.col("c.value")
    random = ~value.rlike(PLACEHOLDER) & value.rlike("[0-9]") & value.rlike("[A-Za-z]") & (entropy(value) >= LEAST_BITS)
    verdict = F.when((F.col("n_owners") > max_owners) | (F.col("n_repos") > max_repos), "copied").when(random, "live").otherwise("weak")
    judged = rows.select("_row", "c", "vhash").join(counted, "vhash").select("_row", F.struct("c.start", "c.rank", "c.kind", "c.end", "c.vstart", "vhash", "n_owners", "n_repos", verdict.alias("verdict")).alias("c"))
    per_row = judged.groupBy("_row").agg(F.sort_array(F.collect_list("c")).alias("judged"))
    return found.join(per_row, "_row", "left").drop("_row", "_owner", "_repo")


def op2_secret_ownership(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Spans of all documents' secrets, base kinds and live-looking values."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "source", "lang")
    found = scan(docs)
    c, judged = F.col("candidates"), F.coalesce(F.col("judged"), F.array().cast("array<struct<start:int,rank:int,kind:string,end:int,vstart:int,vhash:string,n_owners:bigint,n_repos:bigint,verdict:string>>"))
    n = lambda kind: F.size(F.filter(c, lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")
    is_a = lambda v: F.size(F.filter(judged, lambda s: s["verdict"] == v)).cast("long")
    added = F.array_distinct(F.transform(F.filter(judged, lambda s: s["verdict"] == "live"), lambda s: F.struct(s["vstart"].alias("start"), F.lit(len(KINDS)).alias("rank"), F.lit("live").alias("kind"), s["end"].alias("end"))))
    base = F.transform(c, lambda s: F.struct(s["start"].alias("start"), s["rank"].alias("rank"), s["kind"].alias("kind"), s["end"].alias("end")))
    return found.select("doc_id", n("assign"), n("access"), n("hex"), F.sha2(joined(c), 256).alias("base_sha256"), joined(F.sort_array(F.concat(base, added))).alias("spans"), is_a("live").alias("n_live"), is_a("copied").alias("n_copied"))


def _kind_sql(kind: str, rank: int, group: int, least: int) -> str:
    pattern = _SCAN[kind].replace("'", "''")
    return f"""
SELECT rid, kind, rank, pos, start, "end", value FROM (
  SELECT rid, '{kind}' AS kind, {rank} AS rank, pos, value,
         sum(length(piece) + length(m)) OVER (PARTITION BY rid ORDER BY pos) - length(m) AS start,
         sum(length(piece) + length(m)) OVER (PARTITION BY rid ORDER BY pos) AS "end"
  FROM (SELECT rid, unnest(regexp_extract_all(t, '{pattern}', 0)) AS m, unnest(regexp_extract_all(t, '{pattern}', {group})) AS value,
               unnest(string_split_regex(t, '{pattern}')) AS piece, unnest(range(1, 1 + len(string_split_regex(t, '{pattern}')))) AS pos FROM d)
  WHERE m IS NOT NULL) WHERE length(value) >= {least}"""


ORACLE = f"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS t, coalesce(source, chr(0)) AS o, concat(coalesce(source, chr(0)), chr(1), coalesce(lang, chr(0))) AS r FROM documents),
c AS ({" UNION ALL ".join(_kind_sql(k, i, g, n) for i, (k, _, g, n) in enumerate(KINDS))}),
f AS (SELECT value, count(DISTINCT o) AS owners, count(DISTINCT r) AS repos FROM c JOIN d USING (rid) GROUP BY value),
j AS (SELECT c.*, CASE WHEN owners > {MAX_OWNERS} OR repos > {MAX_REPOS} THEN 'copied'
        WHEN NOT regexp_matches(value, '{PLACEHOLDER}') AND regexp_matches(value, '[0-9]') AND regexp_matches(value, '[A-Za-z]')
             AND round(list_entropy(string_split(value, '')), 6) >= {LEAST_BITS} THEN 'live' ELSE 'weak' END AS verdict FROM c JOIN f USING (value)),
s AS (SELECT rid, kind, rank, start, "end" FROM j UNION SELECT rid, 'live', {len(KINDS)}, "end" - length(value), "end" FROM j WHERE verdict = 'live'),
a AS (SELECT rid, string_agg(concat(kind, ':', start, ':', "end"), ',' ORDER BY start, rank) AS spans FROM s GROUP BY rid),
b AS (SELECT rid, count(*) FILTER (WHERE kind = 'assign') AS n_assign, count(*) FILTER (WHERE kind = 'access') AS n_access, count(*) FILTER (WHERE kind = 'hex') AS n_hex,
             string_agg(concat(kind, ':', start, ':', "end"), ',' ORDER BY start, rank) AS base,
             count(*) FILTER (WHERE verdict = 'live') AS n_live, count(*) FILTER (WHERE verdict = 'copied') AS n_copied FROM j GROUP BY rid)
SELECT doc_id, coalesce(n_assign, 0) AS n_assign, coalesce(n_access, 0) AS n_access, coalesce(n_hex, 0) AS n_hex, sha256(coalesce(base, '')) AS base_sha256,
       coalesce(spans, '') AS spans, coalesce(n_live, 0) AS n_live, coalesce(n_copied, 0) AS n_copied
FROM d LEFT JOIN a USING (rid) LEFT JOIN b USING (rid)
"""

QUERIES = {"op2_secret_ownership": op2_secret_ownership}
ORACLES = {"op2_secret_ownership": ORACLE}
