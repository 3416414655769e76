"""Secret scan with corpus-wide ownership of what is found, DataFrame operations only.

Three base kinds are matched leftmost and without overlap, each for itself: ``assign`` (a password-like name, a
colon or equals sign and a value of 8 characters or more), ``access`` (AKIA and capitals or digits, 16 or more)
and ``hex`` (32 or more of 0-9a-f); matches that are too short are dropped after matching. Base spans always stay.

The method proper: every candidate's value is hashed and its distinct repositories and owners are counted over the
whole corpus. A value that EXAMPLE_OWNERS or more owners share is an example that got copied around; one that a
single owner has is live-looking; what lies between is undecided. The same verdict admits a wider kind, ``opaque``
(24 or more letters, digits, ``_`` or ``-`` holding both a letter and a digit, outside all base spans), that
would be too noisy alone: it gives a span only where a single owner has it.

Positions are code points, end exclusive. Null text counts as empty; rows without candidates have zero counts and
empty strings (the hash is that of the empty string); repeated rows are scanned each; a null owner is an owner of its
own; empty tables give no rows. Regular expressions only ever advance (each match resumes at the end of the one
before), so very long texts take time in proportion.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathsieve.scratch import Scratch

# Fixed patterns: names, separators and alphabets of the base kinds. Group 1 is what the value is taken from.
ASSIGN = r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"(AKIA[A-Z0-9]+)"
HEX = r"([0-9a-f]+)"
OPAQUE = r"((?<![A-Za-z0-9_-])(?=[A-Za-z_-]*[0-9])(?=[0-9_-]*[A-Za-z])[A-Za-z0-9_-]{24,})"
#: kind -> (pattern, least characters of the value, a cheap test that a text may hold one)
KINDS = {
    "assign": (ASSIGN, 8, ASSIGN),
    "access": (ACCESS, 16, r"AKIA[A-Z0-9]{12}"),
    "hex": (HEX, 32, r"[0-9a-f]{32}"),
    "opaque": (OPAQUE, 24, OPAQUE),
}
BASE = ("assign", "access", "hex")
EXAMPLE_OWNERS = 3
SPAN = "array<struct<start:int,stop:int,kind:string,rank:int,value:string>>"


def _sql(pattern: str) -> str:
    return "'" + pattern.replace("\\", "\\\\").replace("'", "\\'") + "'"


def _spans(kind: str) -> F.Column:
    """The kind's spans in the column ``body``: prefixes and matches are taken alternately and their lengths summed."""
    pattern, least, hint = KINDS[kind]
    # A hex run shorter than 32 is passed over at once, as runs are maximal; the other kinds are dropped afterwards.
    body = r"((?<![0-9a-f])[0-9a-f]{32,})" if kind == "hex" else pattern
    step = _sql(r"(?s)\G(.*?)(" + body + ")")
    rank = list(KINDS).index(kind)
    folded = f"""
      aggregate(
        arrays_zip(regexp_extract_all(body, {step}, 1), regexp_extract_all(body, {step}, 2), regexp_extract_all(body, {step}, 3)),
        named_struct('at', 0, 'found', cast(array() AS {SPAN})),
        (s, m) -> named_struct(
          'at', s.at + length(m.`0`) + length(m.`1`),
          'found', if(length(m.`2`) >= {least},
            concat(s.found, array(named_struct('start', s.at + length(m.`0`), 'stop', s.at + length(m.`0`) + length(m.`1`),
                                               'kind', '{kind}', 'rank', {rank}, 'value', m.`2`))),
            s.found)),
        s -> s.found)"""
    return F.expr(f"CASE WHEN body RLIKE {_sql(hint)} THEN {folded} ELSE cast(array() AS {SPAN}) END")


def scan(docs: DataFrame, owner: str = "source", repository: str | None = None) -> DataFrame:
    """One row per row of ``docs``: doc_id, owner, repository, base and opaque spans (no shuffle)."""
    repo = F.col(repository or owner).cast("string")
    rows = docs.select(
        "doc_id", F.col(owner).cast("string").alias("owner"), repo.alias("repository"), F.coalesce("text", F.lit("")).alias("body")
    )
    rows = rows.select("*", *(_spans(k).alias(k) for k in KINDS))
    base = rows.select("doc_id", "owner", "repository", F.concat(*BASE).alias("base"), "opaque")
    free = F.filter("opaque", lambda o: ~F.exists("base", lambda b: (b["start"] < o["stop"]) & (o["start"] < b["stop"])))
    return base.select("doc_id", "owner", "repository", "base", free.alias("opaque"))


def ownership(found: DataFrame) -> DataFrame:
    """value_hash, n_repositories, n_owners, n_places, verdict ('example', 'live', 'undecided') over the whole corpus.

    Distinct (value, owner, repository) triples are formed before anything is counted, so a value that a third of
    all rows hold weighs as much as it has owners.
    """
    each = found.groupBy("value_hash", "owner", "repository").agg(F.count(F.lit(1)).alias("places"))
    owned = each.groupBy("value_hash", "owner").agg(F.count(F.lit(1)).alias("repos"), F.sum("places").alias("places"))
    per = owned.groupBy("value_hash").agg(
        F.sum("repos").alias("n_repositories"), F.count(F.lit(1)).alias("n_owners"), F.sum("places").alias("n_places")
    )
    verdict = F.when(F.col("n_owners") >= EXAMPLE_OWNERS, "example").when(F.col("n_owners") == 1, "live").otherwise("undecided")
    return per.withColumn("verdict", verdict)


def _joined(spans: str) -> F.Column:
    return F.expr(
        f"array_join(transform(array_sort({spans}, (a, b) -> CASE WHEN a.start <> b.start THEN a.start - b.start ELSE a.rank - b.rank END), "
        "s -> concat(s.kind, ':', s.start, ':', s.stop)), ',')"
    )


def find_secrets(docs: DataFrame, owner: str = "source", repository: str | None = None) -> DataFrame:
    """Per row: doc_id, n_assign, n_access, n_hex, base_sha256, spans, n_live, n_example, live_spans."""
    scratch = Scratch(docs.sparkSession, "secrets")
    rows = scratch.keep(scan(docs, owner, repository).withColumn("row", F.monotonically_increasing_id()))
    places = rows.where("size(base) + size(opaque) > 0").select("row", "owner", "repository", F.explode(F.concat("base", "opaque")).alias("span"))
    places = places.withColumn("value_hash", F.unhex(F.sha2("span.value", 256)))
    verdicts = ownership(places.select("value_hash", "owner", "repository")).select("value_hash", "verdict")
    judged = places.select("row", "value_hash", "span").join(verdicts.hint("merge"), "value_hash")
    per_row = judged.groupBy("row").agg(F.collect_list(F.struct("span.*", "verdict")).alias("judged"))
    out = rows.join(per_row.hint("merge"), "row", "left")
    nothing = "cast(array() AS array<struct<start:int,stop:int,kind:string,rank:int,value:string,verdict:string>>)"
    out = out.withColumn("judged", F.expr(f"coalesce(judged, {nothing})"))
    n = lambda test: F.expr(f"cast(size(filter(judged, s -> {test})) AS bigint)")
    return out.withColumn("kept", F.expr("filter(judged, s -> s.kind <> 'opaque' OR s.verdict = 'live')")).select(
        "doc_id",
        *(n(f"s.kind = '{k}'").alias(f"n_{k}") for k in BASE),
        F.sha2(_joined("base"), 256).alias("base_sha256"),
        _joined("kept").alias("spans"),
        n("s.verdict = 'live'").alias("n_live"),
        n("s.verdict = 'example'").alias("n_example"),
        _joined("filter(judged, s -> s.verdict = 'live')").alias("live_spans"),
    )
