"""Secret scans over an incremental ledger of blobs, in DataFrame operations only.

Every version of a text is addressed by the SHA-256 of its content.  A ledger (a table in
a store that all executors share) holds the findings of each pair of blob and rule
version.  A scan takes one representative row of every blob that the ledger lacks for the
rules' version, reads that text once, appends its findings, and joins them back to every
row that holds the blob.  A new version of the rules scans every blob anew, new copies of
known texts scan nothing.

Scans that run at once may append a blob twice; a reader takes one row of each.  Native throughout: places come from the lengths of the matches of a pattern and of the
gaps between them, in code points.

Defined results: null is empty; empty texts have no finding; rows that repeat each get a row
of their own; rows with a null doc_id are scanned like others; an empty table gives no rows; very long texts take
time linear in their matches; spans that start together are ordered by the list of rules.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..scratch import new_path

#: Steps of a walk over an array that grows.
CHUNK = 256
SPAN = "array<struct<kind:string,start:long,end:long>>"


@dataclass(frozen=True)
class Rule:
    """Matches of ``pattern``, kept where ``group`` has at least ``least`` characters.

    ``sign``: text that any match contains; rows without it skip the pattern.
    """

    kind: str
    pattern: str
    least: int = 0
    group: int = 0
    sign: str = ""


# The patterns of secrets.
BASE_RULES = (
    Rule("assign", r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 6, 2),
    # a run's matches that are long enough are those of the pattern with the length in it
    Rule("access", "AKIA[A-Z0-9]{16,}", sign="AKIA"),
    Rule("hex", "[0-9a-f]{24,}"),
)
MORE_RULES = (
    Rule("pem", "-----BEGIN [A-Z ]{0,40}PRIVATE KEY-----", sign="PRIVATE KEY-----"),
    Rule("jwt", r"eyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}", sign=".eyJ"),
    Rule("github", "gh[pousr]_[A-Za-z0-9]{36,}", sign="gh"),
    Rule("slack", "xox[abprs]-[A-Za-z0-9-]{10,}", sign="xox"),
)
RULES = BASE_RULES + MORE_RULES


def rules_version(rules: tuple[Rule, ...] = RULES) -> str:
    return hashlib.sha256(repr(rules).encode()).hexdigest()[:16]


def let(value: Column, of) -> Column:
    """``of(value)`` with the value worked out once."""
    return F.element_at(F.transform(F.array(value), of), 1)


def by_chunks(items: Column, zero: Column, total, each) -> Column:
    """Arrays of ``each(chunk, carried)`` for chunks of ``items`` one after the other, joined up.

    ``total(carried, chunk)`` carries a number on.  Arrays only grow within a chunk, so the
    time is linear in the items (but for a small square of the number of chunks).
    """

    def walk(own: Column) -> Column:
        chunk = lambda c: F.slice(own, c * CHUNK + 1, F.lit(CHUNK))
        start = F.struct(zero.alias("at"), F.array().cast("array<bigint>").alias("out"))
        step = lambda s, c: F.struct(total(s["at"], chunk(c)).alias("at"), F.array_append(s["out"], s["at"]).alias("out"))
        carried = F.aggregate(F.sequence(F.lit(0), F.floor((F.size(own) - 1) / CHUNK).cast("int")), start, step, lambda s: s["out"])
        return F.flatten(F.transform(carried, lambda at, c: each(chunk(c), at)))

    return let(items, walk)


def spans(text: Column, rule: Rule) -> Column:
    """All spans of one rule, left to right, as an array of (kind, start, end)."""
    pattern = F.lit(rule.pattern)
    matches = F.regexp_extract_all(text, pattern, F.lit(0))
    kept = F.transform(F.regexp_extract_all(text, pattern, F.lit(rule.group)), lambda x: F.char_length(x) >= rule.least)
    lengths = F.transform(F.split(text, rule.pattern, -1), lambda x: F.char_length(x).cast("long"))
    steps = F.arrays_zip(lengths.alias("gap"), F.transform(matches, lambda x: F.char_length(x).cast("long")).alias("match"), kept.alias("kept"))
    length = lambda x: x["gap"] + F.coalesce(x["match"], F.lit(0).cast("long"))

    def found(chunk: Column, at: Column) -> Column:
        def step(state: Column, x: Column) -> Column:
            start = state["at"] + x["gap"]
            end = state["at"] + length(x)
            span = F.struct(F.lit(rule.kind).alias("kind"), start.alias("start"), end.alias("end"))
            return F.struct(end.alias("at"), F.when(x["kept"], F.array_append(state["out"], span)).otherwise(state["out"]).alias("out"))

        return F.aggregate(chunk, F.struct(at.alias("at"), F.array().cast(SPAN).alias("out")), step, lambda s: s["out"])

    total = lambda at, chunk: F.aggregate(chunk, at, lambda n, x: n + length(x))
    some = (F.contains(text, F.lit(rule.sign)) & F.rlike(text, pattern)) if rule.sign else F.rlike(text, pattern)
    return F.when(some, by_chunks(steps, F.lit(0).cast("long"), total, found)).otherwise(F.array().cast(SPAN))


def ordered(found: Column, rules: tuple[Rule, ...]) -> Column:
    """By start, then by the place of the kind in the list of rules."""
    kinds = F.array(*[F.lit(r.kind) for r in rules])
    keyed = F.transform(found, lambda s: F.struct(s["start"].alias("start"), F.array_position(kinds, s["kind"]).alias("n"), s["end"].alias("end"), s["kind"].alias("kind")))
    return F.transform(F.array_sort(keyed), lambda s: F.struct(s["kind"].alias("kind"), s["start"].alias("start"), s["end"].alias("end")))


def scan_texts(text: Column, rules: tuple[Rule, ...] = RULES) -> Column:
    return ordered(F.concat(*[spans(text, r) for r in rules]), rules)


def read_ledger(spark: SparkSession, path: str) -> DataFrame:
    schema = f"blob binary, rules string, spans {SPAN}"
    try:
        return spark.read.schema(schema).parquet(path)
    except AnalysisException:
        return spark.createDataFrame([], schema)


def scan(docs: DataFrame, ledger: str, rules: tuple[Rule, ...] = RULES, text: str = "text", out: str = "spans") -> DataFrame:
    """``docs`` and their spans in column ``out``; appends the unseen blobs' findings to the ledger."""
    spark, version = docs.sparkSession, rules_version(rules)
    known = read_ledger(spark, ledger).filter(F.col("rules") == version)
    body = F.coalesce(F.col(text), F.lit(""))
    addressed = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.unhex(F.sha2(body.cast("binary"), 256)).alias("blob"), body.alias("body"))
    # one row stands for a blob; the text itself is not part of this shuffle
    unseen = addressed.groupBy("blob").agg(F.min("doc_id").alias("of")).join(known.select("blob"), "blob", "left_anti")
    fresh = addressed.join(unseen.withColumnRenamed("blob", "b"), (F.col("blob") == F.col("b")) & F.col("doc_id").eqNullSafe(F.col("of")))
    found = fresh.select("blob", F.lit(version).alias("rules"), scan_texts(F.col("body"), rules).alias("spans")).dropDuplicates(["blob"])
    found.write.mode("append").parquet(ledger)
    hits = read_ledger(spark, ledger).filter((F.col("rules") == version) & (F.size("spans") > 0)).select(F.col("blob").alias("__blob"), F.col("spans").alias(out)).dropDuplicates(["__blob"])
    paths = docs.drop(out, "__blob").withColumn("__blob", F.unhex(F.sha2(body.cast("binary"), 256)))
    return paths.join(hits, "__blob", "left").drop("__blob").withColumn(out, F.coalesce(out, F.array().cast(SPAN)))


def joined(found: Column) -> Column:
    return F.array_join(F.transform(found, lambda s: F.concat_ws(":", s["kind"], s["start"], s["end"])), ",")


def _of_kind(kind: str):
    return lambda s: s["kind"] == kind


def findings(docs: DataFrame, ledger: str | None = None) -> DataFrame:
    """(doc_id, n_assign, n_access, n_hex, base_sha256, spans) of every row."""
    found = scan(docs.select("doc_id", "text"), ledger or new_path(docs.sparkSession, "secrets-ledger"))
    base = [r.kind for r in BASE_RULES]
    counts = [F.size(F.filter("spans", _of_kind(k))).cast("long").alias(f"n_{k}") for k in base]
    return found.select(F.col("doc_id").cast("long").alias("doc_id"), *counts, F.sha2(joined(F.filter("spans", lambda s: s["kind"].isin(base))).cast("binary"), 256).alias("base_sha256"), joined(F.col("spans")).alias("spans"))


def redacted(text: Column, found: Column, mark: str = "[SECRET]") -> Column:
    """The text with every span replaced; spans that overlap are replaced together."""

    def pieces(chunk: Column, at: Column) -> Column:
        """What stands before each span that overlaps none before it; ``at``: where the last span ended."""

        def step(state: Column, s: Column) -> Column:
            gap = F.substring(text, (state["at"] + 1).cast("int"), (s["start"] - state["at"]).cast("int"))
            apart = (s["start"] >= state["at"]) & ((s["start"] > state["at"]) | (state["at"] == 0))
            return F.struct(F.greatest(state["at"], s["end"]).alias("at"), F.when(apart, F.array_append(state["out"], F.concat(gap, F.lit(mark)))).otherwise(state["out"]).alias("out"))

        return F.aggregate(chunk, F.struct(at.alias("at"), F.array().cast("array<string>").alias("out")), step, lambda s: s["out"])

    last = lambda at, chunk: F.aggregate(chunk, at, lambda n, s: F.greatest(n, s["end"]))
    zero = F.lit(0).cast("long")
    end = F.substring(text, (last(zero, found) + 1).cast("int"), F.char_length(text))
    done = F.concat(F.array_join(by_chunks(found, zero, last, pieces), ""), end)
    return F.when(F.size(found) > 0, done).otherwise(text)
