"""Operator 3: URL verdicts from rules, else from a tree of path templates per host.

DataFrame functions only. A path's segments are first made lexical templates (numbers,
identifiers). Then the tree of each host is walked from its root down, all hosts level by
level at once. A node looks at its branches: one that is too rare to stand alone, or whose
labels don't differ from its siblings' by a two-proportion test, is merged into the node's
wildcard branch. What was merged is one branch from there on: its subtrees are pooled, and
the next level is judged on the pooled counts. A branch without labels says nothing against
its siblings and is merged. Templates that result pool the labels of all their URLs, and one
is rejected where its purity, the share of bad labels smoothed towards the host's and the
whole table's, reaches a bound.

All statistics are sums over (host, lexical path), pre-aggregated before each shuffle,
so a host with a third of all pages is a few rows. A rule fits its host and subdomains
where the path starts with the rule's path; the longest wins and overrides the method.

Nulls: a null url or one without ``://`` has an empty host and path and a template of
its own; a null page_id stays. Repeated rows each give a row; an empty table none.
Without labels nothing is rejected by the method. Other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from spectext.llm.common import forget, staged

#: (host and path, verdict); fixed by the contract.
RULES = (("net/", "block"), ("example.net/en/", "allow"), ("example.com/de/", "block"), ("org/fr/", "allow"))

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

#: A branch stands alone only with so many URLs, and this share of its node's.
BRANCH_ROWS, BRANCH_SHARE = 20, 0.02
#: Standard deviations by which a branch's labels must differ from its siblings'.
BRANCH_Z = 2.6
#: Levels that are judged one by one; what lies deeper is one segment, spelled as it is.
TREE_LEVELS = 12
#: Labels that the host's rate, and for a host the table's rate, weigh in smoothing.
PRIOR_LABELS = 5.0
#: Smoothed purity of bad labels from which a template is rejected.
REJECT_PURITY = 0.5


def host_of(url: Column) -> Column:
    host = F.when(F.instr(url, "://") > 0, F.regexp_extract(url, "(?s)^.*?://([^/?#]*)", 1))
    return F.translate(F.coalesce(host, F.lit("")), UPPER, LOWER)


def path_of(url: Column) -> Column:
    return F.coalesce(F.when(F.instr(url, "://") > 0, F.regexp_extract(url, "(?s)^.*?://[^/?#]*([^?#]*)", 1)), F.lit(""))


def rule_for(host: Column, path: Column, rules: tuple[tuple[str, str], ...] = RULES) -> tuple[Column, Column]:
    """(rule, verdict) of the longest rule that fits, else nulls."""
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for text, says in sorted(rules, key=lambda r: len(r[0])):  # the longest is asked first
        domain, slash, rest = text.partition("/")
        fits = ((host == domain) | F.endswith(host, F.lit("." + domain))) & F.startswith(path, F.lit(slash + rest))
        rule, verdict = F.when(fits, F.lit(text)).otherwise(rule), F.when(fits, F.lit(says)).otherwise(verdict)
    return rule, verdict


def lexical(path: Column) -> Column:
    """Segments with numbers and identifiers generalised."""

    def segment(s: Column) -> Column:
        plain = F.regexp_replace(s, "[0-9]+", "{n}")
        return F.when(F.rlike(s, F.lit("^(?=.*[0-9])[0-9a-fA-F-]{12,}$")), F.lit("{id}")).otherwise(plain)

    parts = F.transform(F.filter(F.split(path, "/"), lambda s: s != ""), segment)
    deep = F.concat(F.slice(parts, 1, TREE_LEVELS - 1), F.array(F.array_join(F.slice(parts, TREE_LEVELS, 1 << 30), "/")))
    return F.when(F.size(parts) > TREE_LEVELS, deep).otherwise(parts)


def merged_level(paths: DataFrame, level: int) -> DataFrame:
    """paths with template carried on by the name of the level's segment. paths: host, lex, n, k, b, template."""
    here = paths.where(F.size("lex") >= level).withColumn("segment", F.element_at("lex", F.lit(level)))
    branch = here.groupBy("host", "template", "segment").agg(*(F.sum(c).alias(c) for c in "nkb"))
    node = branch.groupBy("host", "template").agg(*(F.sum(c).alias(f"node_{c}") for c in "nkb"))
    other_k, other_b = F.col("node_k") - F.col("k"), F.col("node_b") - F.col("b")
    pooled = (F.col("node_b") + 1) / (F.col("node_k") + 2)
    spread = F.sqrt(pooled * (1 - pooled) * (1 / F.col("k") + 1 / other_k))
    z = F.when((F.col("k") > 0) & (other_k > 0), F.abs(F.col("b") / F.col("k") - other_b / other_k) / spread).otherwise(0.0)
    alone = (F.col("n") >= BRANCH_ROWS) & (F.col("n") >= BRANCH_SHARE * F.col("node_n")) & (z >= BRANCH_Z)
    # A node with one branch has nothing to merge it with.
    alone = alone | (F.col("n") == F.col("node_n"))
    named = branch.join(node, ["host", "template"]).select("host", "template", "segment", F.when(alone, F.col("segment")).otherwise("*").alias("name"))
    done = paths.where(F.size("lex") < level)
    longer = F.concat("template", F.when(F.col("template") == "/", "").otherwise("/"), "name")
    carried = here.join(named, ["host", "template", "segment"]).select("host", "lex", "n", "k", "b", longer.alias("template"))
    return done.unionByName(carried)


def template_verdicts(urls: DataFrame) -> DataFrame:
    """host, lex -> template, its labels and smoothed purity. urls: host, lex (array), bad (1, 0 or null)."""
    counted = urls.groupBy("host", "lex").agg(F.count("*").alias("n"), F.count("bad").alias("k"), F.coalesce(F.sum("bad"), F.lit(0)).alias("b"))
    pools = staged(counted.withColumn("template", F.lit("/")), "url-paths")
    for level in range(1, (pools.agg(F.max(F.size("lex"))).first()[0] or 0) + 1):
        before, pools = pools, staged(merged_level(pools, level), "url-paths")
        forget(pools.sparkSession, before.staged_at)

    whole = pools.agg(F.sum("k").alias("all_k"), F.sum("b").alias("all_b"))
    hosts = pools.groupBy("host").agg(F.sum("k").alias("host_k"), F.sum("b").alias("host_b"))
    by_template = pools.groupBy("host", "template").agg(F.sum("k").alias("n_labelled"), F.sum("b").alias("n_bad"))
    all_k, all_b = whole.first() or (0, 0)
    base = (all_b or 0) / all_k if all_k else 0.0
    host_rate = (F.col("host_b") + PRIOR_LABELS * base) / (F.col("host_k") + PRIOR_LABELS)
    purity = (F.col("n_bad") + PRIOR_LABELS * host_rate) / (F.col("n_labelled") + PRIOR_LABELS)
    rated = by_template.join(hosts, "host").select("host", "template", "n_labelled", "n_bad", purity.alias("purity"))
    return pools.select("host", "lex", "template").join(rated, ["host", "template"])


def url_filter(pages: DataFrame, labels: DataFrame, key: Column, rules: tuple[tuple[str, str], ...] = RULES) -> DataFrame:
    """A verdict for every page.

    labels: label_id and bad (1 or 0); key: the pages' column that names a label_id.
    """
    url = F.col("url").cast("string")
    given = pages.select("page_id", host_of(url).alias("host"), path_of(url).alias("path"), key.alias("label_id"))
    given = given.withColumn("lex", lexical(F.col("path")))
    once = labels.where("label_id is not null").groupBy("label_id").agg(F.max("bad").alias("bad"))
    verdicts = template_verdicts(given.join(once, "label_id", "left").select("host", "lex", "bad"))
    rule, says = rule_for(F.col("host"), F.col("path"), rules)
    # A prior alone rejects nothing: some label of the template's own must speak against it.
    method = F.when((F.col("purity") >= REJECT_PURITY) & (F.col("n_bad") > 0), "block").otherwise("allow")
    out = given.join(verdicts, ["host", "lex"], "left")
    return out.select("page_id", "host", "path", rule.alias("rule"), F.coalesce(says, method).alias("verdict"), "template", F.coalesce("n_labelled", F.lit(0)).alias("n_labelled"), "purity")
