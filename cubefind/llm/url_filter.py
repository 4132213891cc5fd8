"""URL filtering by rules and by a path-template tree learnt per host.

Rules name a host (its subdomains included) and a path prefix; the longest that fits decides. Urls that a rule decides
are the labelled ones, unless the caller gives labels of their own.

The tree: a path's segments become shapes (hexadecimal and digit runs as wildcards) and rows are first added up by
(host, shapes), which makes a host of any size a few rows. Then, level after level from the root,
  1. a node whose children are effectively `many` or more (the inverse of the sum of their squared shares of rows, which does
     not depend on how many rows there are) has a variable segment: its children become the wildcard;
  2. sibling branches that are statistically similar merge into one. A branch is similar if what lies beneath it is spread
     over the same tails as beneath all its siblings (chi-square at z), and, where it has `evidence` labels, its blocked share
     does not differ from that of all labelled siblings (two-sided test at z). So branches without labels join the
     labelled ones that look like them.
A template is rejected when its purity reaches `purity`, on `evidence` labels at least: the blocked share of its labelled
urls, smoothed with `strength` labels at its host's share, which is smoothed likewise with the overall share. Urls that no rule
decides take their template's verdict.

All steps are DataFrame aggregations and joins on the added-up table; the depth of the tree is bounded by `levels`
(deeper segments stay as they are, in one shape).

Defined results: a null url, or one without "://", has empty host and path, and no rule; urls whose template has too
few labels are allowed; of rules equally long the one that comes first alphabetically decides, block before allow under
one rule; repeated rows count each; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import string

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cubefind.llm.shared import stored

AFTER = r"(?s)^.*?://(.*)$"
PARTS = r"(?s)^([^/?#]*)([^?#]*)"


def host_and_path(url: Column) -> tuple[Column, Column]:
    after = F.coalesce(F.regexp_extract(url.cast("string"), AFTER, 1), F.lit(""))
    host = F.translate(F.regexp_extract(after, PARTS, 1), string.ascii_uppercase, string.ascii_lowercase)
    return host, F.regexp_extract(after, PARTS, 2)


def best_rule(host: Column, path: Column, rules: list[tuple[str, str, str]]) -> Column:
    """struct(rule, verdict) of the longest fitting rule (host, path, verdict), or null."""
    found: Column = F.lit(None).cast("struct<rule:string,verdict:string>")
    order = sorted(rules, key=lambda r: (-len(r[0] + r[1]), r[0] + r[1], r[2] != "block"))
    for name, start, verdict in reversed(order):
        fits = ((host == name) | host.endswith("." + name)) & path.startswith(start)
        found = F.when(fits, F.struct(F.lit(name + start).alias("rule"), F.lit(verdict).alias("verdict"))).otherwise(found)
    return found


def shapes(path: Column, levels: int) -> Column:
    """The segments of a path with digit and hexadecimal runs as wildcards; what is deeper than `levels` as one."""
    text = F.regexp_replace(F.regexp_replace(path, r"[0-9a-f]*[0-9][0-9a-f]{7,}", "{h}"), r"[0-9]+", "{n}")
    parts = F.array_remove(F.split(text, "/"), "")
    deep = F.size(parts) > levels
    return F.when(deep, F.concat(F.slice(parts, 1, levels - 1), F.array(F.array_join(F.slice(parts, levels, 10_000), "/")))).otherwise(parts)


def learn_templates(urls: DataFrame, levels: int = 4, many: float = 12.0, z: float = 2.58, evidence: int = 5) -> DataFrame:
    """urls: host, shape (array), labelled, blocked (0 or 1). Returns host, shape, template, and the sums n, labelled,
    blocked of each (host, shape)."""
    tree = urls.groupBy("host", "shape").agg(F.count("*").alias("n"), F.sum("labelled").alias("labelled"), F.sum("blocked").alias("blocked"))
    tree = stored(tree.withColumn("template", F.col("shape")), "templates")
    node, branch = ["host", "parent"], ["host", "parent", "child"]
    for level in range(levels):
        here = F.size("template") > level
        parent = F.slice("template", 1, level) if level else F.array().cast("array<string>")
        tail = F.slice("template", level + 2, 10_000)

        def cut(tree: DataFrame) -> DataFrame:
            return tree.withColumns({"parent": F.when(here, parent), "child": F.when(here, F.get("template", F.lit(level))), "tail": F.when(here, tail)})

        def put(mark: str):
            return F.concat(parent, F.array(F.lit(mark)), tail)

        below = cut(tree)
        kids = below.where("child is not null").groupBy(*branch).agg(F.sum("n").cast("double").alias("n"))
        variable = kids.groupBy(*node).agg((F.sum("n") * F.sum("n") / F.sum(F.col("n") * F.col("n"))).alias("effective"))
        variable = variable.where(F.col("effective") >= many).select(*node, F.lit(True).alias("variable"))
        tree = below.join(variable, node, "left").withColumn("template", F.when(F.col("variable"), put("*")).otherwise(F.col("template"))).select(*tree.columns)

        below = cut(tree)
        leaves = below.where("child <> '*'").groupBy(*branch, "tail").agg(F.sum("n").cast("double").alias("n"), F.sum("labelled").alias("seen"), F.sum("blocked").alias("bad"))
        tails = leaves.groupBy(*node, "tail").agg(F.sum("n").alias("of_tail"))
        spread = tails.groupBy(*node).agg(F.sum("of_tail").alias("all"), (F.count("*") - 1).alias("freedom"))
        own = leaves.groupBy(*branch).agg(F.sum("n").alias("own"), F.sum("seen").alias("seen"), F.sum("bad").alias("bad"))
        labelled = own.where(F.col("seen") >= evidence).groupBy(*node).agg(F.sum("seen").alias("all_seen"), F.sum("bad").alias("all_bad"))
        squares = leaves.join(tails, [*node, "tail"]).groupBy(*branch).agg(F.sum(F.col("n") * F.col("n") / F.col("of_tail")).alias("squares"))
        each = own.join(squares, branch).join(spread, node).join(labelled, node, "left")
        distance = F.col("squares") * F.col("all") / F.col("own") - F.col("own")
        same_tails = distance <= F.col("freedom") + z * F.sqrt(2.0 * F.col("freedom")) + 1e-9
        # one label of either kind is added, so that a pool of one kind still has a spread
        share = (F.col("all_bad") + 0.5) / (F.col("all_seen") + 1)
        same_share = (F.col("seen") < evidence) | (F.abs(F.col("bad") / F.greatest("seen", F.lit(1)) - share) <= z * F.sqrt(share * (1 - share) / F.greatest("seen", F.lit(1))))
        alike = each.where(same_tails & same_share).select(*branch, F.lit(True).alias("alike"))
        several = alike.groupBy(*node).agg(F.count("*").alias("k")).where("k > 1").select(*node)
        alike = alike.join(several, node, "left_semi")
        below = below.join(alike, branch, "left")
        tree = stored(below.withColumn("template", F.when(F.col("alike"), put("+")).otherwise(F.col("template"))).select(*tree.columns), "templates")
    return tree


def judge(
    pages: DataFrame, rules: list[tuple[str, str, str]], label: Column | None = None, levels: int = 4, purity: float = 0.8, strength: float = 4.0, evidence: int = 5
) -> DataFrame:
    """page_id, row_id, host, path, rule, verdict, template. label: 1 blocked, 0 allowed, null unlabelled; default: the rule's verdict."""
    host, path = host_and_path(F.col("url"))
    rows = pages.select("page_id", F.monotonically_increasing_id().alias("row_id"), host.alias("host"), path.alias("path"), *([label.cast("int").alias("label")] if label is not None else []))
    rows = rows.withColumn("best", best_rule(F.col("host"), F.col("path"), rules)).withColumn("shape", shapes(F.col("path"), levels))
    if label is None:
        rows = rows.withColumn("label", F.when(F.col("best").isNotNull(), (F.col("best.verdict") == "block").cast("int")))
    counted = rows.select("host", "shape", F.col("label").isNotNull().cast("long").alias("labelled"), F.coalesce("label", F.lit(0)).cast("long").alias("blocked"))
    tree = learn_templates(counted, levels=levels, evidence=evidence)
    templates = tree.groupBy("host", "template").agg(F.sum("labelled").alias("seen"), F.sum("blocked").alias("bad"))
    overall = tree.agg(F.try_divide(F.sum("blocked"), F.sum("labelled")).alias("share")).first()["share"]
    hosts = tree.groupBy("host").agg(((F.sum("blocked") + strength * float(overall if overall is not None else 0.0)) / (F.sum("labelled") + strength)).alias("prior"))
    smooth = (F.col("bad") + strength * F.col("prior")) / (F.col("seen") + strength)
    templates = templates.join(hosts, "host").withColumn("rejected", (F.col("seen") >= evidence) & (smooth >= purity))
    known = tree.select("host", "shape", "template").join(templates.select("host", "template", "rejected"), ["host", "template"])
    known = known.select("host", "shape", "rejected", F.concat(F.lit("/"), F.array_join("template", "/")).alias("template"))
    learnt = F.when(F.col("rejected"), "block").otherwise("allow")
    return rows.join(known, ["host", "shape"]).select("page_id", "row_id", "host", "path", F.col("best.rule").alias("rule"), F.coalesce("best.verdict", learnt).alias("verdict"), "template")
