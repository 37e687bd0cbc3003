"""Secret scans over an incremental blob ledger.

Every version of every file is a row (path, text). Contents are addressed by SHA-256;
the ledger holds one row for each (blob, rule, rule version) that was ever scanned, with
the spans found. A scan

1. hashes all rows on the JVM, and tests each for the signs of the rules (a pattern that
   every match of a rule must hold),
2. picks one row for each unseen content; a content without a sign needs no further look,
   and only the texts of the others travel,
3. scans a blob with the rules whose (blob, rule, version) the ledger lacks,
4. appends to the ledger, and joins all findings back to all paths by the address.

So a content that a thousand paths or versions share is scanned once, a second scan of
the same table scans nothing, and raising one rule's version rescans that rule alone.

Base rules keep the leftmost non-overlapping matches of their pattern and drop those
that fail their length; later rules add spans of other kinds. A null text counts as
empty; rows with equal or null ids are kept each; no rows give no findings.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from sigrules.plans.storage import materialize


@dataclass(frozen=True)
class Rule:
    """A pattern; group ``part`` of a match must have ``least`` characters.

    With ``until``, a span goes on to the next match of that pattern, and there is none
    without one: two passes over a text, however many beginnings lack their end. Every match holds ``sign``, which is read by Java and Python alike; empty: any text may match.
    """

    kind: str
    pattern: str
    least: int = 1
    part: int = 0
    sign: str = ""
    version: int = 1
    until: str = ""

    def spans(self, text: str):
        if self.sign and not _compiled(self.sign).search(text):
            return
        if self.until:
            ends, at = _compiled(self.until).finditer(text), 0
            stop = next(ends, None)
            for m in _compiled(self.pattern).finditer(text):
                while stop is not None and stop.start() < m.end():
                    stop = next(ends, None)
                if stop is None:
                    return
                if m.start() >= at:
                    at = stop.end()
                    yield m.start(), at
            return
        for m in _compiled(self.pattern).finditer(text):
            if m.end(self.part) - m.start(self.part) >= self.least:
                yield m.start(), m.end()


_patterns: dict[str, re.Pattern] = {}


def _compiled(pattern: str) -> re.Pattern:
    if pattern not in _patterns:
        _patterns[pattern] = re.compile(pattern)
    return _patterns[pattern]


#: The base kinds, in the order in which ties of their start are listed.
BASE_RULES = (
    Rule("assign", r"""((?ai:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 6, 2, sign=r"""[dDtTnNyY]["']?\x20*[:=]"""),
    Rule("access", r"AKIA[A-Z0-9]{16,}", 20, sign="AKIA"),
    Rule("hex", r"[0-9a-f]{24,}", 24, sign="[0-9a-f]{24}"),
)
#: Further kinds; their prefixes and lengths follow the public formats of the credentials.
MORE_RULES = (
    Rule("private_key", r"-----BEGIN [A-Z ]{0,40}PRIVATE KEY(?: BLOCK)?-----", sign="-----BEGIN", until=r"-----END [A-Z ]{0,40}PRIVATE KEY(?: BLOCK)?-----"),
    Rule("jwt", r"\beyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}", sign="eyJ"),
    Rule("github", r"\b(?:gh[pousr]_[A-Za-z0-9]{36,}|github_pat_[A-Za-z0-9_]{40,})", sign="gh[pousr]_|github_pat_"),
    Rule("slack", r"\bxox[abprs]-[A-Za-z0-9-]{10,}", sign="xox[abprs]-"),
    Rule("google_api", r"\bAIza[A-Za-z0-9_-]{35}", sign="AIza"),
    Rule("stripe", r"\b[rs]k_live_[A-Za-z0-9]{16,}", sign="k_live_"),
    Rule("temporary_access", r"\bASIA[A-Z0-9]{16}\b", sign="ASIA[A-Z0-9]{16}"),
    Rule("bearer", r"\bBearer\x20+[A-Za-z0-9._~+/-]{20,}=*", sign="Bearer\\x20"),
    Rule("url_password", r"\b[a-z][a-z0-9+.-]{0,30}://[^\s/:@]{1,64}:[^\s/:@]{3,64}@", sign="://[^/:@]{1,64}:"),
)
RULES = BASE_RULES + MORE_RULES
SPAN = "array<struct<start:long,stop:long>>"
LEDGER = f"blob string, rule string, version int, spans {SPAN}"


def with_address(versions: DataFrame, text: str = "text") -> DataFrame:
    return versions.withColumn("blob", F.sha2(F.coalesce(F.col(text), F.lit("")), 256))


def has_sign(text: Column, rules: tuple[Rule, ...]) -> Column:
    if not all(r.sign for r in rules):
        return F.lit(True)
    return text.rlike("|".join(f"(?:{r.sign})" for r in rules))


def scan_blobs(blobs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """Ledger rows of (blob, text, known), where ``known`` lists the rule versions already scanned.

    Rules without a finding give a row too: it says that the pair was scanned.
    """
    span = pa.list_(pa.struct([("start", pa.int64()), ("stop", pa.int64())]))

    def scan(batches):
        for batch in batches:
            out: tuple[list, ...] = ([], [], [], [])
            for blob, text, known in zip(batch.column(0).to_pylist(), batch.column(1), batch.column(2).to_pylist(), strict=True):
                text, known = text.as_py(), set(known or ())
                for rule in rules:
                    if f"{rule.kind}@{rule.version}" in known:
                        continue
                    spans = [{"start": a, "stop": b} for a, b in rule.spans(text)]
                    for col, value in zip(out, (blob, rule.kind, rule.version, spans), strict=True):
                        col.append(value)
            yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.string()), pa.array(out[1], pa.string()), pa.array(out[2], pa.int32()), pa.array(out[3], span)], ["blob", "rule", "version", "spans"])

    return blobs.mapInArrow(scan, LEDGER)


def unseen(versions: DataFrame, ledger: DataFrame | None, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """One row (blob, path_, sign, known) for each content that some rule version hasn't seen.

    Only ids and addresses are shuffled to choose the row that stands for a content, and
    tasks combine their own copies first.
    """
    text = F.coalesce("text", F.lit(""))
    chosen = with_address(versions).select("blob", "path_", has_sign(text, rules).alias("sign")).groupBy("blob").agg(F.min("path_").alias("path_"), F.max("sign").alias("sign"))
    if ledger is None:
        return chosen.withColumn("known", F.lit(None).cast("array<string>"))
    wanted = spark_rules(versions, rules)
    seen = ledger.join(F.broadcast(wanted), ["rule", "version"]).groupBy("blob").agg(F.collect_set(F.concat_ws("@", "rule", "version")).alias("known"))
    return chosen.join(seen, "blob", "left").filter(F.coalesce(F.size("known"), F.lit(0)) < len(rules))


def fresh_rows(versions: DataFrame, ledger: DataFrame | None, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """Ledger rows of all unseen pairs of blob and rule version."""
    todo = materialize(unseen(versions, ledger, rules), "secret-unseen")
    every = F.array(*(F.struct(F.lit(r.kind).alias("rule"), F.lit(r.version).alias("version")) for r in rules))
    left = F.filter(every, lambda r: ~F.array_contains(F.coalesce("known", F.array().cast("array<string>")), F.concat_ws("@", r["rule"], r["version"])))
    blank = todo.filter("not sign").select("blob", F.explode(left).alias("r")).select("blob", "r.rule", "r.version", F.array().cast(SPAN).alias("spans"))
    texts = versions.select("path_", F.coalesce("text", F.lit("")).alias("text"))
    texts = with_address(texts.filter(has_sign(F.col("text"), rules)))
    ours = todo.filter("sign").select(F.col("blob").alias("blob_"), F.col("path_").alias("chosen_"), "known")
    met = texts.join(ours, texts["path_"].eqNullSafe(ours["chosen_"]) & (texts["blob"] == ours["blob_"]))
    # rows repeated with their id and text would be scanned twice: one is enough
    return scan_blobs(met.select("blob", "text", "known"), rules).dropDuplicates(["blob", "rule", "version"]).unionByName(blank)


def spark_rules(df: DataFrame, rules: tuple[Rule, ...]) -> DataFrame:
    return df.sparkSession.createDataFrame([(r.kind, r.version) for r in rules], "rule string, version int")


def update_ledger(versions: DataFrame, ledger_path: str | None = None, rules: tuple[Rule, ...] = RULES, path_column: str = "doc_id", text: str = "text") -> DataFrame:
    """Scan what the ledger lacks and return the ledger; with a path, it is appended there."""
    spark = versions.sparkSession
    renamed = versions.select(F.col(path_column).alias("path_"), F.col(text).alias("text"))
    ledger = None
    if ledger_path is not None:
        ledger = spark.createDataFrame([], LEDGER) if not _exists(spark, ledger_path) else spark.read.schema(LEDGER).parquet(ledger_path)
    fresh = fresh_rows(renamed, ledger, rules)
    if ledger_path is None:
        return materialize(fresh, "secret-ledger")
    materialize(fresh, "secret-new").write.mode("append").parquet(ledger_path)
    return spark.read.schema(LEDGER).parquet(ledger_path)


def _exists(spark, path: str) -> bool:
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    files = where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    return files.exists(where)


def findings(versions: DataFrame, ledger: DataFrame, rules: tuple[Rule, ...] = RULES, path_column: str = "doc_id", text: str = "text") -> DataFrame:
    """All rows of ``versions`` with ``found``: array of (start, place, kind, stop) over the current rules.

    The ledger's findings are few: only blobs with a span are joined.
    """
    order = {r.kind: k for k, r in enumerate(rules)}
    place = F.element_at(F.create_map(*(F.lit(x) for kv in order.items() for x in kv)), F.col("rule"))
    current = ledger.filter(F.size("spans") > 0).join(F.broadcast(spark_rules(ledger, rules)), ["rule", "version"])
    flat = current.select("blob", F.explode("spans").alias("s"), "rule", place.alias("place"))
    found = flat.groupBy("blob").agg(F.sort_array(F.collect_list(F.struct(F.col("s.start").alias("start"), "place", F.col("rule").alias("kind"), F.col("s.stop").alias("stop")))).alias("found"))
    paths = with_address(versions, text).select(F.col(path_column), "blob")
    joined = paths.join(found, "blob", "left")
    empty = F.array().cast("array<struct<start:bigint,place:int,kind:string,stop:bigint>>")
    return joined.withColumn("found", F.coalesce("found", empty))


def rendered(found: Column) -> Column:
    return F.concat_ws(",", F.transform(found, lambda x: F.concat_ws(":", x["kind"], x["start"].cast("string"), x["stop"].cast("string"))))


def digest(found: DataFrame) -> DataFrame:
    """doc_id, counts of the base kinds, the digest of the base spans, and all spans."""
    base = F.filter("found", lambda x: x["place"] < len(BASE_RULES))

    def count(kind: str) -> Column:
        return F.size(F.filter("found", lambda x: x["kind"] == kind)).cast("long").alias(f"n_{kind}")

    return found.select("doc_id", *(count(r.kind) for r in BASE_RULES), F.sha2(rendered(base), 256).alias("base_sha256"), rendered(F.col("found")).alias("spans"))
