"""URL filter by per-host trees of path templates, in DataFrame operations only.

Explicit rules (host suffix and path prefix, the longest wins) come first. For the rest, paths
become templates: segments that vary by form (digits, mixed) turn into wildcards at once;
segments of a branch turn into one when the branch has many rare children, level by level from
the root, so that what lies below a wildcard is pooled. Sibling branches whose labelled shares
don't differ by more than chance are then merged into a wildcard, level by level from the leaves.
A template is rejected when its share of blocked labels, smoothed with its parent branch's, reaches
a threshold; one without labels thus backs off up its host's tree, and each branch of that to the
same branch of the host's parent domain. A branch's share is that of its labelled children, each
counted once: many pages of one child say little of its siblings, as many pages of one host say
little of the domain's other hosts. Labels are the rules' own verdicts unless a labelled table of
URLs is given.

All statistics are counts by template, combined before shuffling: the tree is as large as the
number of distinct templates, not of pages. A host with a third of all pages meets its
templates in a join that adaptive execution may split.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sigsieve.llm.common import cut

# Fixed values: (verdict, host, path prefix).
RULES = (("block", "net", "/"), ("allow", "example.net", "/en/"), ("block", "example.com", "/de/"), ("allow", "org", "/fr/"))

FOLD = ("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def host_and_path(url: F.Column) -> tuple[F.Column, F.Column]:
    """Host (folded) and path of a URL; both empty if it is null or has no ``://``."""
    has = F.coalesce(F.instr(url, "://") > 0, F.lit(False))
    tail = F.substring(url, F.instr(url, "://") + 3, F.length(url))
    host = F.translate(F.regexp_extract(tail, "^([^/?#]*)", 1), *FOLD)
    path = F.regexp_extract(tail, "^[^/?#]*([^?#]*)", 1)
    return F.when(has, host).otherwise(""), F.when(has, path).otherwise("")


def rule_column(rules=RULES) -> tuple[F.Column, F.Column]:
    """The longest fitting rule's text and verdict, or nulls."""
    host, path = F.col("host"), F.col("path")
    text = verdict = F.lit(None).cast("string")
    for v, h, p in sorted(rules, key=lambda r: len(r[1] + r[2])):
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        text, verdict = F.when(fits, F.lit(h + p)).otherwise(text), F.when(fits, F.lit(v)).otherwise(verdict)
    return text, verdict


def typed_path(path: F.Column) -> F.Column:
    """Path with segments that vary by form as wildcards (an ending keeps its place)."""
    digits = F.regexp_replace(path, "/[0-9]+(?=/|$)", "/*")
    return F.regexp_replace(F.regexp_replace(digits, "/[^/]*[0-9][^/.]*(?=/|$)", "/*"), "/[^/]*[0-9][^/]*(\\.[A-Za-z]+)(?=/|$)", "/*$1")


def _level(segs: F.Column, d: int) -> tuple[F.Column, F.Column, F.Column]:
    """What lies above a segment, the segment, and what lies below it."""
    return F.array_join(F.slice(segs, 1, d), "/").alias("above"), F.get(segs, F.lit(d)).alias("s"), F.array_join(F.slice(segs, F.lit(d + 2), F.size(segs)), "/").alias("below")


def widen(paths: DataFrame, d: int, min_children: int, rare_share: float) -> DataFrame:
    """Literal segments at a depth become wildcards where their branch has many rare children."""
    above, s, _ = _level(F.col("segs"), d)
    plain = paths.where(F.size("segs") > d).select("host", above, s, "n").where("instr(s, '*') = 0")
    child = plain.groupBy("host", "above", "s").agg(F.sum("n").alias("n"))
    wide = child.groupBy("host", "above").agg(F.count(F.lit(1)).alias("kinds"), F.sum("n").alias("all")).where((F.col("kinds") >= min_children) & (F.col("kinds") >= rare_share * F.col("all")))
    out = paths.withColumn("above", above).join(wide.select("host", "above", F.lit(True).alias("wide")), ["host", "above"], "left")
    starred = F.transform("segs", lambda x, i: F.when((i == d) & (F.instr(x, "*") == 0), F.lit("*")).otherwise(x))
    return out.withColumn("segs", F.when(F.col("wide"), starred).otherwise(F.col("segs"))).drop("above", "wide")


def merge(paths: DataFrame, d: int, min_labels: int, z: float) -> DataFrame:
    """Sibling segments at a depth whose labelled shares differ by chance only become one wildcard.

    Siblings have the same way above and, as far as it is merged already, the same form below.
    """
    above, s, below = _level(F.col("final"), d)
    child = paths.where(F.size("final") > d).select("host", above, s, below, "b", "a").groupBy("host", "above", "below", "s").agg(F.sum("b").alias("b"), F.sum("a").alias("a")).where("a + b > 0")
    pool = child.groupBy("host", "above", "below").agg((F.sum("b") / F.sum(F.col("a") + F.col("b"))).alias("p"), F.count(F.lit(1)).alias("siblings")).where("siblings > 1")
    n = F.col("a") + F.col("b")
    gap = F.abs(F.col("b") / n - F.col("p"))
    alike = child.join(pool, ["host", "above", "below"]).where((n >= min_labels) & (gap <= z * F.sqrt(F.col("p") * (1 - F.col("p")) / n) + 1e-9))
    out = paths.withColumns({"above": above, "s": s, "below": below}).join(alike.select("host", "above", "below", "s", F.lit(True).alias("alike")), ["host", "above", "below", "s"], "left")
    starred = F.transform("final", lambda x, i: F.when((i == d) & (F.instr(x, "*") == 0), F.lit("*")).otherwise(x))
    return out.withColumn("final", F.when(F.col("alike"), starred).otherwise(F.col("final"))).drop("above", "s", "below", "alike")


def template_tree(counted: DataFrame, min_children: int = 16, rare_share: float = 0.25, min_labels: int = 5, z: float = 2.0, prior: float = 0.25, strength: float = 4.0, depth: int = 6) -> DataFrame:
    """(host, typed, template, score) from (host, typed, n, n_block, n_allow), one row per typed path.

    The tree has ``depth`` levels; what a longer path has below them is one wildcard ``**``.
    """
    counted = cut(counted)
    segs = F.split("typed", "/")
    paths = counted.select("host", "typed", "n", F.col("n_block").alias("b"), F.col("n_allow").alias("a"), F.when(F.size(segs) > depth + 1, F.concat(F.slice(segs, 1, depth + 1), F.array(F.lit("**")))).otherwise(segs).alias("segs"))
    levels = (paths.agg(F.max(F.size("segs"))).first()[0] or 1) - 1
    for d in range(1, levels + 1):
        paths = cut(widen(paths, d, min_children, rare_share))  # else each level would plan all before it twice
    paths = paths.withColumn("final", F.col("segs"))
    for d in range(levels, 0, -1):
        paths = cut(merge(paths, d, min_labels, z))
    paths = cut(paths.select("host", "typed", "b", "a", F.array_join("segs", "/").alias("literal"), F.array_join("final", "/").alias("template")))
    node = paths.groupBy("host", "template").agg(F.sum("b").alias("b"), F.sum("a").alias("a"))
    ways = paths.select("host", F.col("literal").alias("template"), "b", "a").union(node.select("host", "template", F.lit(0).alias("b"), F.lit(0).alias("a"))).groupBy("host", "template").agg(F.sum("b").alias("b"), F.sum("a").alias("a"))
    node = node.join(branch_shares(ways, prior, strength), (node["host"] == F.col("__h")) & (node["template"] == F.col("__t"))).drop("__h", "__t")
    node = node.withColumn("score", (F.col("b") + F.col("back") * strength) / (F.col("a") + F.col("b") + F.lit(strength)))
    return paths.select("host", "typed", "template").join(node.select("host", "template", "score"), ["host", "template"]).select("host", "typed", "template", "score")


def parent_domain(host: F.Column) -> F.Column:
    """The last two labels of a name of three or more; null for shorter names and addresses."""
    return F.when((F.size(F.split(host, "\\.")) > 2) & ~host.rlike("^[0-9.:]*$"), F.substring_index(host, ".", -2))


def branch_shares(leaf: DataFrame, prior: float, strength: float) -> DataFrame:
    """(__h, __t, back): the smoothed share of the branch that each (host, template) hangs from.

    From the host's root down, each branch's share over its children is smoothed with that of
    the branch above, the root's with the prior. Before a host's own branch, the same branch of
    its parent domain counts: there each host with labels is one unit.
    """
    parts = F.split("template", "/")
    above = leaf.select("host", "template", "a", "b", F.posexplode(F.slice(parts, F.lit(1), F.size(parts) - 1)).alias("depth", "s"))
    above = above.select("host", "template", "a", "b", "depth", F.array_join(F.slice(parts, F.lit(1), F.col("depth") + 1), "/").alias("branch"), F.get(parts, F.col("depth") + 1).alias("child"))
    child = above.groupBy("host", "depth", "branch", "child").agg(F.sum("b").alias("b"), F.sum("a").alias("a")).where("a + b > 0")
    share = child.groupBy("host", "depth", "branch").agg(F.sum(F.col("b") / (F.col("a") + F.col("b"))).alias("share"), F.count(F.lit(1)).alias("labelled"))
    wider = share.withColumn("domain", parent_domain(F.col("host"))).where("domain is not null").groupBy("domain", "depth", "branch").agg(F.sum(F.col("share") / F.col("labelled")).alias("share"), F.count(F.lit(1)).alias("labelled"))
    own = above.select("host", "template", "depth", "branch")
    step = lambda near: F.struct("depth", F.lit(near).alias("near"), "share", "labelled").alias("w")
    found = own.join(share, ["host", "depth", "branch"]).select("host", "template", step(1))
    found = found.union(own.withColumn("domain", parent_domain(F.col("host"))).join(wider, ["domain", "depth", "branch"]).select("host", "template", step(0)))
    found = found.groupBy("host", "template").agg(F.array_sort(F.collect_list("w")).alias("way"))
    back = F.aggregate(F.coalesce("way", F.array().cast("array<struct<depth:int,near:int,share:double,labelled:bigint>>")), F.lit(float(prior)), lambda x, w: (w["share"] + x * strength) / (w["labelled"] + F.lit(float(strength))))
    return leaf.select("host", "template").join(found, ["host", "template"], "left").select(F.col("host").alias("__h"), F.col("template").alias("__t"), back.alias("back"))


def judge_urls(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", rules=RULES, labels: DataFrame | None = None, threshold: float = 0.5, **tree) -> DataFrame:
    """Verdict on each row's URL: (id, host, path, rule, verdict, template, score).

    ``rule`` is null where none fits and the tree decides. A null URL, or one without ``://``,
    has empty host and path, the root template and the prior's score, so it is allowed.
    A URL that no rule fits is blocked if the labels of its template and of the branches above are.
    Repeated rows and URLs count as often as they occur. ``labels`` (url, blocked boolean) may
    replace the rules' verdicts as evidence. Other columns are ignored; empty gives empty.
    """

    def parsed(df: DataFrame, *keep) -> DataFrame:
        df = df.select(*keep, F.col(url_col).cast("string").alias("__url"))
        host, path = host_and_path(F.col("__url"))
        df = df.select(*keep, host.alias("host"), path.alias("path"))
        rule, verdict = rule_column(rules)
        return df.select("*", rule.alias("rule"), verdict.alias("ruled"), typed_path(F.col("path")).alias("typed"))

    rows = parsed(pages, id_col)
    one = lambda c: F.sum(F.when(c, 1).otherwise(0))
    if labels is None:
        counted = rows.groupBy("host", "typed").agg(F.count(F.lit(1)).alias("n"), one(F.col("ruled") == "block").alias("n_block"), one(F.col("ruled") == "allow").alias("n_allow"))
    else:
        seen = parsed(labels, "blocked").groupBy("host", "typed").agg(one(F.col("blocked")).alias("n_block"), one(~F.col("blocked")).alias("n_allow"))
        counted = rows.groupBy("host", "typed").agg(F.count(F.lit(1)).alias("n")).join(seen, ["host", "typed"], "left").na.fill(0)
    nodes = template_tree(counted, **tree).select(F.col("host").alias("__h"), F.col("typed").alias("__t"), "template", "score")
    out = rows.join(nodes, (F.col("host") == F.col("__h")) & (F.col("typed") == F.col("__t")), "left")
    own = F.when(F.col("score") >= threshold, F.lit("block")).otherwise(F.lit("allow"))
    return out.select(id_col, "host", "path", "rule", F.coalesce("ruled", own).alias("verdict"), "template", "score")
