"""Secret scanning over an incremental ledger of content-addressed blobs. DataFrame operations only.

Every historical version of every path is addressed by the SHA-256 of its content. The ledger records which rule versions
have seen which blob, and with what spans; a scan reads only blobs with a rule version still to see, appends what it finds,
and joins the ledger's findings back to all paths that hold, or have held, the blob.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ._common import fresh_path


@dataclass(frozen=True)
class Rule:
    """A kind of secret. ``hints``: a text without any of these (in lower case) cannot match. ``group``, ``least``: matches
    whose group has fewer code points are dropped after matching, so they still use up their text."""

    kind: str
    version: int
    pattern: str
    hints: tuple[str, ...] = ()
    group: int = 0
    least: int = 0

    @property
    def tag(self) -> str:
        return f"{self.kind}@{self.version}"


#: The base kinds in their order. A run of one character class is its longest run, so the least length may stand
#: in the pattern; in `assign` it may not.
BASE = (
    Rule("assign", 1, r"""(?i)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", ("passw", "secret", "token", "apikey", "api_key"), 2, 6),
    Rule("access", 1, r"AKIA[A-Z0-9]{16,}", ("akia",)),
    Rule("hex", 1, r"[0-9a-f]{24,}"),
)
#: Further published formats of credentials.
MORE = (
    Rule("pem", 1, r"-----BEGIN [A-Z ]{0,32}PRIVATE KEY-----", ("-----begin ",)),
    Rule("forge", 1, r"gh[pousr]_[A-Za-z0-9]{36,}", ("ghp_", "gho_", "ghu_", "ghs_", "ghr_")),
    Rule("chat", 1, r"xox[abprs]-[A-Za-z0-9-]{10,}", ("xox",)),
    Rule("jwt", 1, r"eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}", ("eyj",)),
    Rule("url", 1, r"://[^\s/:@]{1,64}:[^\s/:@]{1,64}@", ("://",)),
)
RULES = BASE + MORE

SPAN = "struct<start:bigint,turn:int,end:bigint,kind:string>"
LEDGER = f"blob binary, scanned array<string>, spans array<{SPAN}>"


def none() -> Column:
    """No spans. A function, as columns need a running session."""
    return F.expr(f"cast(array() as array<{SPAN}>)")


def spans_of(text: Column, low: Column, rule: Rule, turn: int) -> Column:
    """Matches of a rule as spans in code points: lengths of the text between matches and of the matches, summed up."""
    pattern = F.lit(rule.pattern)
    found = F.regexp_extract_all(text, pattern, F.lit(0))
    kept = F.regexp_extract_all(text, pattern, F.lit(rule.group)) if rule.least else found
    steps = F.zip_with(
        F.slice(F.split(text, rule.pattern, -1), F.lit(1), F.size(found)), F.arrays_zip(found.alias("m"), kept.alias("g")),
        lambda gap, hit: F.struct(F.length(gap).cast("long").alias("gap"), F.length(hit["m"]).cast("long").alias("len"), F.length(hit["g"]).alias("part")),
    )

    def add(acc: Column, s: Column) -> Column:
        start = acc["at"] + s["gap"]
        one = F.array(F.struct(start.alias("start"), F.lit(turn).alias("turn"), (start + s["len"]).alias("end"), F.lit(rule.kind).alias("kind")))
        return F.struct((start + s["len"]).alias("at"), F.when(s["part"] >= rule.least, F.concat(acc["out"], one)).otherwise(acc["out"]).alias("out"))

    spans = F.aggregate(steps, F.struct(F.lit(0).cast("long").alias("at"), none().alias("out")), add, lambda acc: acc["out"])
    maybe = F.lit(True)
    if rule.hints:
        maybe = F.lit(False)
        for h in rule.hints:
            maybe = maybe | low.contains(h)
    else:
        maybe = text.rlike(rule.pattern)
    return F.when(maybe, spans).otherwise(none())


def read_ledger(spark: SparkSession, path: str) -> DataFrame | None:
    jvm = spark.sparkContext._jvm
    at = jvm.org.apache.hadoop.fs.Path(path)
    return spark.read.schema(LEDGER).parquet(path) if at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(at) else None


def scan(versions: DataFrame, ledger_path: str, rules: tuple[Rule, ...] = RULES, content: str = "text") -> DataFrame:
    """``versions`` without ``content``, with ``blob`` and ``spans`` (sorted by start, then rule order) of every row.

    Appends to the ledger at ``ledger_path`` what it scans: each blob once, by the rule versions that have not seen it. A null
    content is the empty blob. Rows repeat as given; an empty table scans nothing. Extra columns pass through untouched, but
    for those named ``blob`` or ``spans``, which these replace.
    """
    spark = versions.sparkSession
    versions = versions.drop(*({"blob", "spans"} - {content}))
    text = F.coalesce(F.col(content), F.lit(""))
    address = F.unhex(F.sha2(text, 256)).alias("blob")
    tags = F.array(*(F.lit(r.tag) for r in rules))
    seen = read_ledger(spark, ledger_path)
    blobs = versions.select(address, text.alias("text_")).dropDuplicates(["blob"])
    if seen is None:
        due = blobs.withColumn("due", tags)
    else:
        known = seen.groupBy("blob").agg(F.array_distinct(F.flatten(F.collect_list("scanned"))).alias("known"))
        due = blobs.join(known, "blob", "left").withColumn("due", F.array_except(tags, F.coalesce("known", F.expr("cast(array() as array<string>)")))).filter(F.size("due") > 0)
    due = due.withColumn("low_", F.lower("text_"))
    each = [F.when(F.array_contains("due", r.tag), spans_of(F.col("text_"), F.col("low_"), r, i)).otherwise(none()) for i, r in enumerate(rules)]
    due.select("blob", F.col("due").alias("scanned"), F.concat(*each).alias("spans")).write.mode("append").parquet(ledger_path)

    # What other rules or earlier versions of these have found stays in the ledger but is not reported.
    turn = F.create_map(*(x for i, r in enumerate(rules) for x in (F.lit(r.tag), F.lit(i))))
    rows = spark.read.schema(LEDGER).parquet(ledger_path).filter(F.size("spans") > 0)
    current = rows.select("blob", F.explode("scanned").alias("tag"), "spans").filter(F.col("tag").isin([r.tag for r in rules]))
    current = current.select("blob", F.transform(F.filter("spans", lambda s: s["kind"] == F.substring_index(F.col("tag"), "@", 1)), lambda s: F.struct(s["start"].alias("start"), turn[F.col("tag")].alias("turn"), s["end"].alias("end"), s["kind"].alias("kind"))).alias("spans"))
    findings = current.filter(F.size("spans") > 0).groupBy("blob").agg(F.array_sort(F.flatten(F.collect_list("spans"))).alias("spans"))
    paths = versions.withColumn("blob", address).drop(content)
    return paths.join(findings, "blob", "left").withColumn("spans", F.coalesce("spans", none()))


def span_text(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def secret_report(docs: DataFrame, ledger_path: str | None = None) -> DataFrame:
    """Counts and spans of each row of ``docs(doc_id, text)``: ``doc_id, n_assign, n_access, n_hex, base_sha256, spans``."""
    ledger_path = ledger_path or fresh_path(docs.sparkSession, "secret-ledger")
    found = scan(docs.select("doc_id", "text"), ledger_path)
    kinds = F.transform("spans", lambda s: s["kind"])
    count = [(F.size(kinds) - F.size(F.array_remove(kinds, r.kind))).cast("long").alias(f"n_{r.kind}") for r in BASE]
    base = F.filter("spans", lambda s: s["kind"].isin([r.kind for r in BASE]))
    return found.select("doc_id", *count, F.sha2(span_text(base), 256).alias("base_sha256"), span_text(F.col("spans")).alias("spans"))


def redact(docs: DataFrame, mark: str = "[secret]", ledger_path: str | None = None) -> DataFrame:
    """``docs`` with every found span replaced by ``mark`` and ``n_chars``, where there is one, counted again.

    Only texts that hold a secret change; a null text stays null. Spans that overlap, whatever their kinds, give one mark that
    covers all of them; spans that only touch give one each.
    """
    ledger_path = ledger_path or fresh_path(docs.sparkSession, "secret-ledger")
    columns = docs.columns
    found = scan(docs.select(F.struct(*(F.col(f"`{c}`") for c in columns)).alias("row"), F.col("text").alias("whole_"), "text"), ledger_path)

    def cut(acc: Column, s: Column) -> Column:
        apart = s["start"] >= acc["end"]  # spans come by start, so nothing before acc.end is left to cut
        between = F.substring(F.col("whole_"), (acc["end"] + 1).cast("int"), (s["start"] - acc["end"]).cast("int"))
        return F.struct(F.when(apart, F.concat(acc["out"], between, F.lit(mark))).otherwise(acc["out"]).alias("out"), F.greatest(acc["end"], s["end"]).alias("end"))

    def rest(acc: Column) -> Column:
        return F.concat(acc["out"], F.substring(F.col("whole_"), (acc["end"] + 1).cast("int"), F.length("whole_")))

    text = F.when(F.size("spans") == 0, F.col("whole_")).otherwise(F.aggregate("spans", F.struct(F.lit("").alias("out"), F.lit(0).cast("long").alias("end")), cut, rest))
    done = found.select("row", "spans", "whole_", text.alias("cut"))
    new = {"text": F.col("cut")}
    if "n_chars" in columns:
        new["n_chars"] = F.when(F.size("spans") == 0, F.col("row.n_chars")).otherwise(F.length("cut").cast(docs.schema["n_chars"].dataType))
    return done.select(*(new.get(c, F.col(f"row.`{c}`")).alias(c) for c in columns))
