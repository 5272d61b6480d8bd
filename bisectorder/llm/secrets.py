"""Secret scanning over an incremental blob ledger, in DataFrame operations only.

Every version of every file is addressed by the SHA-256 of its content.  The ledger
holds which (blob, rule, rule version) pairs were scanned and what was found;
a run scans only pairs that the ledger lacks, then joins findings back to all paths
and versions that carry the blob.

Positions without a Python UDF: matches and the pieces between them alternate, so
the running sum of their lengths (in code points) gives each match's start.  The sum is
taken in stretches, so that texts with very many matches cost little more than their length.

Defined results: null text is the empty blob; repeated rows each get the blob's
findings; empty tables give empty results; other columns are ignored.  Letters of the
keyword rule match in either case, ASCII only.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import documents_of, shared_path


@dataclass(frozen=True)
class Rule:
    """A pattern (Java syntax), the group whose length counts (0: the whole match) and its least length."""

    kind: str
    version: int
    pattern: str
    group: int
    least: int


#: The rules, in the order in which kinds are listed.
RULES = (
    Rule("assign", 1, r"(?i)(password|passwd|secret|token|api_?key)[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)", 2, 6),
    # runs that are too short drop out anyway, and a longer run starts at the same place: the least length stands in the pattern
    Rule("access", 1, r"AKIA[A-Z0-9]{16,}", 0, 20),
    Rule("hex", 1, r"[0-9a-f]{24,}", 0, 24),
)


#: Values that a running fold takes at once.
STRETCH = 128


def _bound(value: Column, body) -> Column:
    """``body`` of a value that is computed once, however often the body names it."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def _before(values: Column, zero: Column, merge) -> Column:
    """For each of an array's values the fold of all values before it.

    Stretches are folded first, then what precedes a stretch, then what precedes a value in its stretch, so
    the work is a small multiple of the length and no array grows by copies.
    """
    fold = lambda xs: F.aggregate(xs, zero, merge)
    # cast: the division of two integers is a double in SQL
    stretch = lambda i: F.floor(i / STRETCH).cast("int")

    def inside(v: Column) -> Column:
        folded = F.transform(F.sequence(F.lit(0), stretch(F.size(v))), lambda j: fold(F.slice(v, j * STRETCH + 1, F.lit(STRETCH))))
        ahead = lambda f: F.transform(f, lambda _, j: fold(F.slice(f, F.lit(1), j)))
        place = lambda a: F.transform(v, lambda _, i: merge(F.get(a, stretch(i)), fold(F.slice(v, stretch(i) * STRETCH + 1, i % STRETCH))))
        return _bound(folded, lambda f: _bound(ahead(f), place))

    return _bound(values, inside)


_ADD = lambda a, b: a + b
SPAN_TYPE = "array<struct<start:int,ord:int,kind:string,end:int>>"


def _spans(text: Column, rule: Rule, order: int) -> Column:
    """Array of (start, kind order, kind, end) of a rule's valid matches."""
    whole = F.regexp_extract_all(text, F.lit(rule.pattern), F.lit(0))
    value = F.regexp_extract_all(text, F.lit(rule.pattern), F.lit(rule.group)) if rule.group else whole
    pieces = F.split(text, rule.pattern, -1)
    lengths = lambda xs: F.transform(xs, lambda x: F.length(x))

    def spans(gaps: Column, sizes: Column, values: Column) -> Column:
        # a match stands behind all pieces and matches before it and its own piece
        steps = F.zip_with(F.slice(gaps, F.lit(1), F.size(sizes)), sizes, lambda g, n: g + n)
        starts = F.zip_with(_before(steps, F.lit(0), _ADD), F.slice(gaps, F.lit(1), F.size(sizes)), _ADD)
        rows = F.zip_with(F.zip_with(starts, sizes, lambda s, n: F.struct(s.alias("s"), n.alias("n"))), values, lambda a, v: F.struct(a["s"].alias("s"), (a["s"] + a["n"]).alias("e"), v.alias("v")))
        kept = F.filter(rows, lambda r: r["v"] >= rule.least)
        return F.transform(kept, lambda r: F.struct(r["s"].alias("start"), F.lit(order).alias("ord"), F.lit(rule.kind).alias("kind"), r["e"].alias("end")))

    found = _bound(lengths(pieces), lambda g: _bound(lengths(whole), lambda n: _bound(lengths(value), lambda v: spans(g, n, v))))
    return F.when(text.rlike(rule.pattern), found).otherwise(F.array().cast(SPAN_TYPE))


def empty_ledger(spark) -> DataFrame:
    return spark.createDataFrame([], f"blob string, rule string, version int, spans {SPAN_TYPE}")


def scan_versions(versions: DataFrame, content: str, ledger: DataFrame | None = None, rules: tuple[Rule, ...] = RULES) -> tuple[DataFrame, DataFrame]:
    """Findings of every row of ``versions`` and the ledger entries made for them.

    Returns (``versions`` columns + ``blob``, ``findings``), (new ledger entries).  Columns of those two names
    in ``versions`` give way to them.
    """
    joined, written = _scanned(versions, content, ledger, rules)
    kept = [c for c in versions.columns if c not in ("blob", "findings")]
    return joined.select(*kept, F.col(BLOB).alias("blob"), F.col(FOUND).alias("findings")), written


#: Names of the columns added while scanning.
BLOB, FOUND = "__blob", "__found"


def _scanned(versions: DataFrame, content: str, ledger: DataFrame | None = None, rules: tuple[Rule, ...] = RULES) -> tuple[DataFrame, DataFrame]:
    """All columns of ``versions`` with BLOB and FOUND, and the new ledger entries, written before they are joined back."""
    spark = versions.sparkSession
    text = F.coalesce(F.col(content), F.lit(""))
    blob = F.sha2(F.encode(text, "UTF-8"), 256)
    blobs = versions.select(blob.alias("blob"), text.alias("__text")).groupBy("blob").agg(F.first("__text").alias("__text"))
    if ledger is not None:
        known = ledger.groupBy("blob").agg(F.collect_set(F.concat_ws("@", "rule", F.col("version").cast("string"))).alias("__done"))
        blobs = blobs.join(known, "blob", "left")
    else:
        blobs = blobs.withColumn("__done", F.array().cast("array<string>"))
    done = F.coalesce("__done", F.array().cast("array<string>"))
    entries = [
        F.when(~F.array_contains(done, f"{r.kind}@{r.version}"), F.struct(F.lit(r.kind).alias("rule"), F.lit(r.version).alias("version"), _spans(F.col("__text"), r, i).alias("spans")))
        for i, r in enumerate(rules)
    ]
    fresh = blobs.select("blob", F.explode(F.filter(F.array(*entries), lambda e: e.isNotNull())).alias("e")).select("blob", "e.rule", "e.version", "e.spans")
    path = shared_path(spark, "ledger")
    fresh.write.parquet(path)
    written = spark.read.schema(fresh.schema).parquet(path)
    known = written if ledger is None else written.unionByName(ledger)
    current = F.lit(False)
    for r in rules:
        current = current | ((F.col("rule") == r.kind) & (F.col("version") == r.version))
    # only blobs with a finding travel to the paths; all others have none
    found = known.where(current & (F.size("spans") > 0)).groupBy(F.col("blob").alias(BLOB)).agg(F.array_sort(F.flatten(F.collect_list("spans"))).alias(FOUND))
    here = versions.withColumn(BLOB, blob)
    joined = here.join(found, BLOB, "left").withColumn(FOUND, F.coalesce(FOUND, F.array().cast(SPAN_TYPE)))
    return joined, written


def digest(findings: Column) -> Column:
    return F.array_join(F.transform(findings, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def find_secrets(docs: DataFrame) -> DataFrame:
    """Digest columns for every document; an empty ledger, so that every blob is scanned."""
    narrow, _ = scan_versions(documents_of(docs), "text")
    count = lambda k: F.size(F.filter("findings", lambda s: s["kind"] == k)).cast("long")
    text = digest(F.col("findings"))
    return narrow.select(
        "doc_id", *[count(r.kind).alias(f"n_{r.kind}") for r in RULES], F.sha2(F.encode(text, "UTF-8"), 256).alias("base_sha256"), text.alias("spans")
    )


def redact(docs: DataFrame, mask: str = "[SECRET]") -> DataFrame:
    """Documents with every finding replaced by ``mask`` (overlapping findings as one); ``n_chars`` follows the text."""
    joined, _ = _scanned(docs, "text")
    base, spans = F.col("text"), F.col(FOUND)
    done = _before(F.transform(spans, lambda f: f["end"]), F.lit(0), lambda a, b: F.greatest(a, b))  # where masks before each finding end

    def piece(f: Column, upto: Column) -> Column:
        return F.when(f["start"] >= upto, F.concat(F.substring(base, upto + 1, f["start"] - upto), F.lit(mask))).otherwise("")

    last = F.aggregate(spans, F.lit(0), lambda n, f: F.greatest(n, f["end"]))
    clean = F.concat(F.array_join(F.zip_with(spans, done, piece), ""), F.substring(base, last + 1, F.length(base)))
    hit = (F.size(spans) > 0) & base.isNotNull()
    out = joined.withColumn("text", F.when(hit, clean).otherwise(base))
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.when(F.size(spans) > 0, F.length("text").cast("long")).otherwise(F.col("n_chars")))
    return out.select(docs.columns)
