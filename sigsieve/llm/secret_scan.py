"""Secret scan over an incremental blob ledger, in DataFrame operations only.

Every version of every document is content-addressed (SHA-256 of its text), every rule by a digest
of its definition. The ledger records which rule versions each blob was scanned with and what they
gave; a run scans only pairs of blob and rule version that it doesn't hold, so a new text meets all
rules and a new or changed rule all texts, and joins findings back to all paths that carry the blob.
Identical texts are folded map-side before any text is shuffled, so a text that a third
of all rows share is scanned once and its findings meet its paths in a splittable join.

Match positions come from the pieces between matches: the k-th match starts after the
first k+1 pieces and k matches, a running sum over the matches of one blob and kind.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from sigsieve.llm.common import cut, fresh

# The pattern of each kind, the group whose length counts, its least length
# and whether the kind is one of the base kinds. Order of kinds breaks ties of spans.
RULES = (
    ("assign", "(?i:(password|passwd|secret|token|api_?key))[\"']?\\x20*[:=]\\x20*[\"']?([A-Za-z0-9+/_.=-]+)", 2, 8, True),
    ("access", "AKIA[A-Z0-9]{12,}", 0, 16, True),
    ("hex", "[0-9a-f]{32,}", 0, 32, True),
    ("pem", "-----BEGIN (?:[A-Z]+ )*PRIVATE KEY-----", 0, 1, False),
    ("jwt", "eyJ[A-Za-z0-9_-]{8,}\\.eyJ[A-Za-z0-9_-]{8,}\\.[A-Za-z0-9_-]{8,}", 0, 1, False),
    ("login", "[a-z][a-z0-9+]*://[^\\x20\\x09-\\x0D/:@]+:[^\\x20\\x09-\\x0D/:@]+@", 0, 1, False),
)

# What every match of a rule's pattern holds. Texts without it aren't searched.
LITERALS = {RULES[1][1]: "AKIA", RULES[3][1]: "-----BEGIN ", RULES[4][1]: "eyJ", RULES[5][1]: "://"}


@dataclass(frozen=True)
class RuleSet:
    rules: tuple = RULES

    @property
    def versions(self) -> tuple[str, ...]:
        """A digest of each rule's whole definition."""
        return tuple(hashlib.sha256(repr(r).encode()).hexdigest()[:16] for r in self.rules)

    def base(self) -> RuleSet:
        return RuleSet(tuple(r for r in self.rules if r[4]))


def with_blob(docs: DataFrame, text_col: str = "text", blob: str = "blob") -> DataFrame:
    """Adds the content address of each row's text; null counts as empty."""
    return docs.withColumn(blob, F.sha2(F.coalesce(F.col(text_col), F.lit("")), 256))


def _todo(blobs: DataFrame, ledger: DataFrame | None, rules: RuleSet) -> DataFrame:
    """Adds ``todo``, the rule versions that the ledger lacks for the blob; rows without any go."""
    every = F.array(*[F.lit(v) for v in rules.versions]).cast("array<string>")
    if ledger is None:
        return blobs.withColumn("todo", every)
    seen = ledger.select("blob", F.explode("rule_versions").alias("v")).where(F.col("v").isin(list(rules.versions))).groupBy("blob").agg(F.collect_set("v").alias("seen"))
    out = blobs.join(seen, "blob", "left").withColumn("todo", F.array_except(every, F.coalesce("seen", F.array().cast("array<string>"))))
    return out.where(F.size("todo") > 0).drop("seen")


def unseen_blobs(docs: DataFrame, ledger: DataFrame | None, rules: RuleSet = RuleSet(), text_col: str = "text") -> DataFrame:
    """(blob, text, todo) once for each blob that the ledger hasn't scanned with all these rules."""
    found = _todo(with_blob(docs.select(F.coalesce(F.col(text_col), F.lit("")).alias("text"))), ledger, rules)
    return found.groupBy("blob").agg(F.first("text").alias("text"), F.first("todo").alias("todo"))


def scan_blobs(blobs: DataFrame, rules: RuleSet = RuleSet()) -> DataFrame:
    """Findings of every blob that has any, by the rules of its ``todo``:
    (blob, spans array<struct<start, kind_no, kind, end, base, version>>)."""
    parts = []
    for no, ((kind, pattern, group, least, base), version) in enumerate(zip(rules.rules, rules.versions, strict=True)):
        p = F.lit(pattern)
        may = F.array_contains("todo", version)
        if pattern in LITERALS:
            may &= F.contains("text", F.lit(LITERALS[pattern]))
        whole = F.regexp_extract_all("text", p, F.lit(0))
        size = F.transform(F.regexp_extract_all("text", p, F.lit(group)) if group else whole, lambda m: F.length(m))
        gaps = F.transform(F.split("text", pattern, -1), lambda m: F.length(m))
        rows = F.arrays_zip(gaps.alias("gap"), F.transform(whole, lambda m: F.length(m)).alias("len"), size.alias("counted"))
        parts.append(F.when(may & F.col("text").rlike(pattern), F.transform(rows, lambda r: F.struct(F.lit(no).alias("kind_no"), F.lit(kind).alias("kind"), F.lit(base).alias("base"), F.lit(version).alias("version"), r["gap"].alias("gap"), r["len"].alias("len"), (r["counted"] >= least).alias("ok")))).alias(f"k{no}"))
    each = blobs.select("blob", F.array(*parts).alias("kinds")).where(F.exists("kinds", lambda k: k.isNotNull()))
    each = each.select("blob", F.explode("kinds").alias("k")).select("blob", F.posexplode("k").alias("i", "m")).select("blob", "i", "m.*")
    before = Window.partitionBy("blob", "kind_no").orderBy("i").rowsBetween(Window.unboundedPreceding, 0)
    end = F.sum(F.col("gap") + F.coalesce("len", F.lit(0))).over(before)
    spans = each.withColumn("end", end).where("ok").select("blob", F.struct((F.col("end") - F.col("len")).alias("start"), "kind_no", "kind", "end", "base", "version").alias("s"))
    return spans.groupBy("blob").agg(F.array_sort(F.collect_list("s")).alias("spans"))


SPANS = "array<struct<start:bigint,kind_no:int,kind:string,end:bigint,base:boolean,version:string>>"


def scan(docs: DataFrame, ledger: DataFrame | None = None, rules: RuleSet = RuleSet(), text_col: str = "text") -> DataFrame:
    """The ledger's new rows: (blob, rule_versions, spans), what was scanned now and what it gave.

    Append them to the ledger; spans are empty for a clean blob.
    """
    findings = scan_blobs(unseen_blobs(docs, ledger, rules, text_col), rules)
    names = _todo(with_blob(docs.select(text_col), text_col).select("blob").distinct(), ledger, rules)
    return names.join(findings, "blob", "left").select("blob", F.col("todo").alias("rule_versions"), F.coalesce("spans", F.array().cast(SPANS)).cast(SPANS).alias("spans"))


def known_findings(ledger: DataFrame, rules: RuleSet) -> DataFrame:
    """(blob, spans) that the ledger holds for these rules, under their present names and order."""
    now = F.create_map(*[x for no, (r, v) in enumerate(zip(rules.rules, rules.versions, strict=True)) for x in (F.lit(v), F.struct(F.lit(no).alias("no"), F.lit(r[0]).alias("kind"), F.lit(r[4]).alias("base")))])
    of_rules = F.filter("spans", lambda s: s["version"].isin(list(rules.versions)))
    renamed = F.transform(of_rules, lambda s: F.struct(s["start"].alias("start"), now[s["version"]]["no"].alias("kind_no"), now[s["version"]]["kind"].alias("kind"), s["end"].alias("end"), now[s["version"]]["base"].alias("base"), s["version"].alias("version")))
    return ledger.select("blob", renamed.alias("spans")).where(F.size("spans") > 0)


def span_text(spans: F.Column) -> F.Column:
    """kind:start:end of every span, comma-joined."""
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def find_secrets(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", rules: RuleSet = RuleSet(), ledger: DataFrame | None = None) -> DataFrame:
    """Counts and spans of each row: (id, n_<base kind>..., base_sha256, spans).

    Spans are whole matches, leftmost and non-overlapping per kind, in code points, end
    exclusive, in order of start, then kind. A null text is empty and has none; repeated
    rows and ids each give their row; an empty table gives an empty result. Other columns
    are ignored. With a ledger, what it holds for these rules is taken from it.
    """
    # cut, so that the join below shuffles both sides itself and may split a blob of many paths
    findings = scan_blobs(unseen_blobs(docs, ledger, rules, text_col), rules)
    if ledger is not None:
        both = findings.select("blob", F.col("spans").cast(SPANS).alias("spans")).unionByName(known_findings(ledger, rules).select("blob", F.col("spans").cast(SPANS).alias("spans")))
        findings = both.groupBy("blob").agg(F.array_sort(F.flatten(F.collect_list("spans"))).alias("spans"))
    findings = cut(findings.select("blob", F.col("spans").cast(SPANS).alias("spans")))
    paths = with_blob(docs.select(id_col, F.col(text_col).alias("__t")), "__t").select(id_col, "blob")
    joined = paths.join(findings, "blob", "left")
    joined = joined.withColumn("spans", F.coalesce("spans", F.array().cast(SPANS)))

    def of_kind(kind: str) -> F.Column:
        return F.size(F.filter("spans", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")

    counts = [of_kind(kind) for kind, _, _, _, base in rules.rules if base]
    return joined.select(id_col, *counts, F.sha2(span_text(F.filter("spans", lambda s: s["base"])), 256).alias("base_sha256"), span_text(F.col("spans")).alias("spans"))


def redact(docs: DataFrame, text_col: str = "text", rules: RuleSet = RuleSet(), mask: str = "[SECRET]") -> DataFrame:
    """Documents whose found secrets are replaced; overlapping spans are masked as one.

    Rows without secrets stay as they are, null texts stay null; all columns stay.
    """
    own, found, at = fresh(docs, "own", "found", "at")
    findings = cut(scan_blobs(unseen_blobs(docs, None, rules, text_col), rules)).withColumnsRenamed({"blob": found, "spans": at})
    joined = with_blob(docs, text_col, own).join(findings, F.col(own) == F.col(found), "left")
    text = F.col(text_col)
    start = F.struct(F.lit(0).cast("long").alias("pos"), F.lit("").alias("out"))
    step = lambda a, s: F.struct(F.greatest(a["pos"], s["end"]).alias("pos"), F.when(s["start"] >= a["pos"], F.concat(a["out"], F.substring(text, (a["pos"] + 1).cast("int"), (s["start"] - a["pos"]).cast("int")), F.lit(mask))).otherwise(a["out"]).alias("out"))
    masked = F.aggregate(at, start, step, lambda a: F.concat(a["out"], F.substring(text, (a["pos"] + 1).cast("int"), F.length(text))))
    return joined.withColumn(text_col, F.when(F.col(at).isNotNull(), masked).otherwise(text)).select(*docs.columns)
