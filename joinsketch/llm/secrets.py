"""Secret scans: candidates by pattern, then corpus-wide ownership frequency of their hashes.

A credential that many repositories or owners hold is an example copied from documentation; one that a single owner
holds looks live. Candidates are found with built-in regular expressions; a lazy gap in front of the pattern gives
their places, so that no Python code runs.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import col, cut, fresh, let, read

# Fixed values of the contract: pattern, number of the group that is the credential, its least length.
BASE = (
    ("assign", "(?i:password|passwd|secret|token|api_?key)[\"']?\\x20*[:=]\\x20*[\"']?([A-Za-z0-9+/_.=-]+)", 1, 12),
    ("access", "AKIA[A-Z0-9]+", 0, 18),
    ("hex", "[0-9a-f]+", 0, 16),
)
#: Public credential formats that the ownership rule judges besides.
FORMATS = (
    ("github", "gh[pousr]_[A-Za-z0-9]{36,}", 0, 40),
    ("slack", "xox[abprs]-[A-Za-z0-9-]{10,}", 0, 15),
    ("stripe", "[rs]k_live_[A-Za-z0-9]{16,}", 0, 24),
    ("google", "AIza[A-Za-z0-9_-]{35}", 0, 39),
    ("jwt", "eyJ[A-Za-z0-9_-]{8,}\\.eyJ[A-Za-z0-9_-]{8,}\\.[A-Za-z0-9_-]{8,}", 0, 28),
    ("pem", "-----BEGIN [A-Z ]{0,20}PRIVATE KEY-----", 0, 27),
)
#: What a text must hold for the format to occur; spares the search in most texts.
CUE = {"access": "AKIA", "github": "gh", "slack": "xox", "stripe": "k_live_", "google": "AIza", "jwt": "eyJ", "pem": "PRIVATE KEY-----"}
#: A cheaper pattern with the same matches once those that are too short are dropped (shorter runs of a maximal run are no matches).
LONG_ONLY = {"hex": "[0-9a-f]{16,}+", "access": "AKIA[A-Z0-9]{14,}+"}
SPAN_TYPE = "array<struct<start:int,stop:int,kind:string,hash:bigint>>"
KINDS = tuple(k for k, *_ in BASE + FORMATS)


def _spans(text: Column, kind: str, pattern: str, group: int, least: int) -> Column:
    """SPAN_TYPE in code points, leftmost non-overlapping; too short ones dropped after the search."""
    # \\G ties each search to the end of the last match: without it a text with no further match is searched from everywhere.
    found = f"(?s)\\G(.*?)({LONG_ONLY.get(kind, pattern)})"
    part = lambda i: F.regexp_extract_all(text, F.lit(found), F.lit(i))
    steps = F.arrays_zip(part(1).alias("gap"), part(2).alias("hit"), (part(2 + group) if group else part(2)).alias("value"))
    start = F.struct(F.lit(0).alias("at"), F.array().cast(SPAN_TYPE).alias("out"))

    def place(a, x):
        begin = a["at"] + F.char_length(x["gap"])
        end = begin + F.char_length(x["hit"])
        span = F.struct(begin.alias("start"), end.alias("stop"), F.lit(kind).alias("kind"), F.xxhash64(x["value"]).alias("hash"))
        return F.struct(end.alias("at"), F.when(F.char_length(x["value"]) >= least, F.array_append(a["out"], span)).otherwise(a["out"]).alias("out"))

    return F.aggregate(steps, start, place, lambda a: a["out"])


def find_candidates(df: DataFrame, text: str, name: str) -> DataFrame:
    """df with column `name`: SPAN_TYPE, all candidates of all kinds, by kind and place."""
    t = F.coalesce(col(text), F.lit(""))
    nothing = F.array().cast(SPAN_TYPE)
    cues = {
        "assign": F.rlike(t, F.lit("(?i)(?:password|passwd|secret|token|api_?key)[\"']?\\x20*[:=]")),
        "hex": F.rlike(t, F.lit("[0-9a-f]{16}")),
    }
    found = []
    for kind, pattern, group, least in BASE + FORMATS:
        cue = cues.get(kind, F.contains(t, F.lit(CUE.get(kind, ""))))
        found.append(F.when(cue, _spans(t, kind, pattern, group, least)).otherwise(nothing))
    return df.withColumn(name, F.concat(*found).cast(SPAN_TYPE))


def ownership(candidates: DataFrame, value_hash: str, owner: str, repository: str) -> DataFrame:
    """(hash, n, owners, repositories): one row per distinct candidate.

    Rows are first counted per (hash, owner, repository) on the map side, so that a value that a third of the
    corpus holds shuffles as few rows as it has owners and repositories.
    """
    h, o, r = col(value_hash), col(owner), col(repository)
    each = candidates.groupBy(h.alias("hash"), o.alias("owner"), r.alias("repository")).agg(F.count(F.lit(1)).alias("n"))
    by_owner = each.groupBy("hash", "owner").agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("repositories"))
    return by_owner.groupBy("hash").agg(F.sum("n").alias("n"), F.count("owner").alias("owners"), F.sum("repositories").alias("repositories"))


def scan(df: DataFrame, key: str, text: str, owner: str, repository: str, copied_from: int = 3, copied_to: int = 6) -> DataFrame:
    """Per row of df: key, n (its number of spans per kind, a map) and spans with a verdict each.

    spans is array<struct<start, stop, kind, verdict>> by start and order of KINDS. verdict is 'example' when
    copied_from or more owners, or copied_to or more repositories, hold the same value, else 'live'. Spans of FORMATS that are examples are left out;
    those of the base stay. Null text: no spans. A null owner or repository counts as no owner or one repository.
    Repeated rows and keys each keep their own result row; an empty table gives an empty result; texts may be of any length. Of the values only hashes are kept and compared.
    """
    name = fresh(df, "_cands")[0]
    found = find_candidates(df, text, name)
    slim = cut(found.select(col(key).alias("k"), col(owner).alias("o"), col(repository).alias("r"), F.col(name).alias("cands")).withColumn("id", F.monotonically_increasing_id()))
    some = slim.filter(F.size("cands") > 0)
    seen = some.select("id", "o", "r", F.explode("cands.hash").alias("h"))
    copied = ownership(seen, "h", "o", "r").filter((F.col("owners") >= copied_from) | (F.col("repositories") >= copied_to)).select(F.col("hash").alias("h"))
    examples = seen.select("id", "h").distinct().join(copied, "h").groupBy("id").agg(F.collect_set("h").alias("examples"))
    order, base = F.array(*[F.lit(k) for k in KINDS]), [k for k, *_ in BASE]

    def judged(known):
        each = F.transform(
            F.col("cands"),
            lambda c: F.struct(c["start"].alias("start"), F.array_position(order, c["kind"]).cast("int").alias("rank"), c["stop"].alias("stop"), c["kind"].alias("kind"), F.when(F.array_contains(known, c["hash"]), "example").otherwise("live").alias("verdict")),
        )
        return F.sort_array(F.filter(each, lambda s: s["kind"].isin(base) | (s["verdict"] == "live")))

    spans = let(F.coalesce(F.col("examples"), F.array().cast("array<bigint>")), judged)
    none = slim.filter(F.size("cands") == 0).withColumn("examples", F.lit(None).cast("array<bigint>"))
    joined = some.join(examples, "id", "left").unionByName(none)
    return joined.select(F.col("k").alias(key), spans.alias("spans"))


def span_text(spans: Column) -> Column:
    """kind:start:stop, comma-joined."""
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["stop"].cast("string"))), ",")


def op7_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Secrets of all documents; owner is the source, repository the source and language. A null text holds none."""
    docs = read(spark, sf_dir, "documents").select("doc_id", "text", "source", F.concat_ws("/", "source", "lang").alias("repository"))
    found = scan(docs, "doc_id", "text", "source", "repository")
    kinds = [k for k, *_ in BASE]
    count = lambda k: F.size(F.filter("spans", lambda s: s["kind"] == k)).cast("bigint")
    return found.select(
        "doc_id", *[count(k).alias(f"n_{k}") for k in kinds],
        F.sha2(span_text(F.filter("spans", lambda s: s["kind"].isin(kinds))), 256).alias("base_sha256"),
        span_text(F.col("spans")).alias("spans"),
        F.size(F.filter("spans", lambda s: s["verdict"] == "live")).cast("bigint").alias("n_live"),
        F.size(F.filter("spans", lambda s: s["verdict"] == "example")).cast("bigint").alias("n_example"),
    )
