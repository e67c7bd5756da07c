"""URL filter: a path-template tree for each host, with labelled purities that shrink to those of their parents.

1. From the host down, the pages of a node are told apart by their next segment; segments that all of them share are
   one edge with it. A segment value stays in the tree if it has at least ``min_support`` pages, whatever its share
   of its parent's pages, unless there is evidence that its place varies; all other values of that place become the
   wildcard ``*``. The evidence is its shape (a number, date, hash or uuid), or fewer than ``many`` pages in a place
   with at least 20 values and fewer than ``many`` pages a value; even so it stays if the two-proportion test tells
   its labelled purity from that of the other values of its place.
   This goes on until no path has a further segment; below a node of fewer pages all is wildcards.
2. Sibling nodes merge into one branch if a two-proportion test can't tell the labelled purities of all that is
   below them apart (both need labels). This holds at every level, so the branch of a template is a path of merged
   nodes. A branch of two is called ``{/a/x|/a/y}``, a larger one ``{/a/x|+n}`` by its first node and the number of
   the others.
3. The purity of a branch is (bad + strength * purity of its parent) / (labelled + strength), that of a host starts
   from the share of bad pages among all labelled ones; so a template without labels has its parent's purity, and
   labels reach the siblings of what they mark. A template is rejected if its purity reaches ``reject_at`` and its
   host has at least ``min_labels`` labelled pages.

Labelled pages are those that a rule of the caller's list decides, plus those of an optional label table.

Every level is one aggregation (with map-side partial sums) and equi-joins with the small tables of nodes and
children, so a host with a third of all pages is split like any other skewed join key; the html column is
never read. Siblings are summed by purity before they are compared, so that one task gets a row for each distinct
purity of a place and not for each child. Trees are never collected.

Edge cases: a null url or one without ``://`` has an empty host and path and is judged like any other page of
the host ``""``; repeated and null ids are kept row by row since nothing is joined on ids; further columns of
the input are ignored; an empty table gives an empty result; a very long path that pages share is one edge.
"""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import drop_table, save_table

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
IDS = "^([0-9][0-9._-]*|(?i)[0-9a-f]{8}(-[0-9a-f]{4}){3}-[0-9a-f]{12}|(?=[a-f]*[0-9])[0-9a-f]{8,})(\\.[A-Za-z]+)?$"  # numbers, dates, uuids, hashes
WIDE = 20  # values from which on a place may vary by their number
LITERAL_RULES = 512  # up to here rules are literals of the plan, beyond it a table


def ascii_lower(c: Column) -> Column:
    return F.translate(c, UPPER, LOWER)


def split_url(url: Column) -> tuple[Column, Column]:
    """Host and path as the module's docstring defines them."""
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substring(url, at + 3, F.length(url))).otherwise(F.lit(""))
    rest = F.coalesce(rest, F.lit(""))
    return ascii_lower(F.regexp_extract(rest, "^([^/?#]*)", 1)), F.regexp_extract(rest, "^[^/?#]*([^?#]*)", 1)


def with_rules(pages: DataFrame, rules: list[tuple[str, str]]) -> DataFrame:
    """pages (host, path) with ``rule`` and ``action`` of the longest rule that fits; nulls where none does. A rule
    is (action, 'host/path')."""
    order = sorted(range(len(rules)), key=lambda k: (len(rules[k][1]), rules[k][1], k))  # of equal ones the last
    if len(rules) <= LITERAL_RULES:
        rule = action = F.lit(None).cast("string")
        for k in order:  # the longest has the last word
            act, text = rules[k]
            rule_host, _, rest = text.partition("/")
            fits = ((F.col("host") == rule_host) | F.col("host").endswith("." + rule_host)) & F.col("path").startswith("/" + rest)
            rule = F.when(fits, F.lit(text)).otherwise(rule)
            action = F.when(fits, F.lit(act)).otherwise(action)
        return pages.withColumn("rule", rule).withColumn("action", action)
    rows = [(n, *rules[k], rules[k][1].partition("/")[0], "/" + rules[k][1].partition("/")[2]) for n, k in enumerate(order)]
    listed = pages.sparkSession.createDataFrame(rows, "_n long, action string, rule string, _host string, _start string")
    labels = F.split("host", "\\.")
    suffixes = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda k: F.concat_ws(".", F.slice(labels, k, F.size(labels))))
    asked = pages.select("host", "path").distinct().withColumn("_host", F.explode(suffixes))
    best = asked.join(listed, "_host").where(F.col("path").startswith(F.col("_start"))).groupBy("host", "path").agg(F.max(F.struct("_n", "rule", "action")).alias("_r"))
    return pages.join(best, ["host", "path"], "left").select(*pages.columns, "_r.rule", "_r.action")


def _told_apart(bad: Column, labelled: Column, other_bad: Column, other_labelled: Column, z: float) -> Column:
    """The pooled two-proportion test; false unless both sides have labels."""
    pooled = F.try_divide(bad + other_bad, labelled + other_labelled)
    error = F.sqrt(pooled * (1 - pooled) * (F.try_divide(F.lit(1), labelled) + F.try_divide(F.lit(1), other_labelled)))
    return F.coalesce(F.abs(F.try_divide(bad, labelled) - F.try_divide(other_bad, other_labelled)) > z * error + 1e-12, F.lit(False))


def _purity_classes(z: float):
    """Joins purities that can't be told apart: in their order, a purity joins the class before it unless the
    pooled two-proportion test separates them. A group has one row for each distinct purity."""

    def classes(group: pd.DataFrame) -> pd.DataFrame:
        g = group.sort_values("purity").reset_index(drop=True)
        number, bad, n, out = -1, 0, 0, []
        for r in g.itertuples():
            if n:
                pooled = (bad + r.bad) / (n + r.labelled)
                error = math.sqrt(pooled * (1 - pooled) * (1 / n + 1 / r.labelled))
            if n and abs(r.bad / r.labelled - bad / n) <= z * error + 1e-12:
                bad, n = bad + r.bad, n + r.labelled
            else:
                number, bad, n = number + 1, r.bad, r.labelled
            out.append(number)
        return pd.DataFrame({"host": g.host, "template": g.template, "purity": g.purity, "class": out})

    return classes


def _shrunk(bad: Column, labelled: Column, parent: Column, strength: float) -> Column:
    return (bad + strength * parent) / (labelled + strength)


def _labels(bad: str) -> list[Column]:
    return [F.count("*").alias("_n"), F.count(bad).alias("_l"), F.coalesce(F.sum(bad), F.lit(0)).alias("_b")]


def _children(counts: DataFrame, min_support: int, many: int, z: float, strength: float) -> DataFrame:
    """Of the values (host, template, _segment) below nodes: _child (the node they become), its branch and purity."""
    node = ["host", "template"]
    # a table, so that the join with it isn't dealt by nodes, of which one may have most values
    totals = save_table(counts.groupBy(*node).agg(F.sum("_n").alias("_all"), F.count("*").alias("_values"), F.sum("_l").alias("_all_l"), F.sum("_b").alias("_all_b")), "totals")
    wide = (F.col("_n") < many) & (F.col("_values") >= WIDE) & (F.col("_all") < many * F.col("_values"))
    own = _told_apart(F.col("_b"), F.col("_l"), F.col("_all_b") - F.col("_b"), F.col("_all_l") - F.col("_l"), z)
    named = F.when((F.col("_n") >= min_support) & (~(wide | F.col("_segment").rlike(IDS)) | own), F.col("_segment")).otherwise(F.lit("*"))
    values = counts.join(totals, node).where(F.col("_all") >= min_support).withColumn("_child", F.concat("template", F.lit("/"), named))
    values = values.select(*node, "_segment", "_child", "_l", "_b", "purity")
    children = values.groupBy(*node, "_child").agg(F.sum("_l").alias("labelled"), F.sum("_b").alias("bad"), F.max("purity").alias("_parent"))
    known = children.where("labelled > 0").withColumn("purity", F.col("bad") / F.col("labelled"))
    sums = known.groupBy(*node, "purity").agg(F.sum("bad").alias("bad"), F.sum("labelled").alias("labelled"))
    classes = sums.groupBy(*node).applyInPandas(_purity_classes(z), "host string, template string, purity double, class int")
    members = known.join(classes, [*node, "purity"]).select(*node, "_child", "class", "labelled", "bad", "_parent")
    branches = members.groupBy(*node, "class").agg(
        F.sum("bad").alias("_b"), F.sum("labelled").alias("_l"), F.max("_parent").alias("_parent"), F.min("_child").alias("_first"), F.max("_child").alias("_last"), F.count("*").alias("_k")
    )
    rest = F.when(F.col("_k") == 2, F.col("_last")).otherwise(F.concat(F.lit("+"), F.col("_k") - 1))
    branch = F.when(F.col("_k") == 1, F.col("_first")).otherwise(F.concat(F.lit("{"), "_first", F.lit("|"), rest, F.lit("}")))
    branches = branches.select(*node, "class", branch.alias("branch"), _shrunk(F.col("_b"), F.col("_l"), F.col("_parent"), strength).alias("_purity"))
    judged = members.join(branches, [*node, "class"]).select(*node, "_child", "branch", "_purity")
    found = values.join(judged, [*node, "_child"], "left")
    # a node without labels is a branch of its own with its parent's purity
    out = save_table(found.select(*node, "_segment", "_child", F.coalesce("branch", "_child").alias("_branch"), F.coalesce("_purity", "purity").alias("_purity")), "children")
    drop_table(totals)
    return out


def template_tree(pages: DataFrame, bad: str = "bad", *, min_support: int = 3, many: int = 10, merge_z: float = 1.96, strength: float = 2.0) -> DataFrame:
    """pages (with host and path) gain ``template``, ``branch``, ``purity`` and ``labelled`` (pages of the host with
    labels). ``bad`` is 1 or 0 for labelled pages and null for the others."""
    columns = [*pages.columns, "template", "branch", "purity", "labelled"]
    pages = save_table(pages.withColumn("_segments", F.split(F.regexp_replace("path", "^/", ""), "/")), "urls")
    hosts = pages.groupBy("host").agg(*_labels(bad))
    prior = hosts.agg((F.coalesce(F.sum("_b"), F.lit(0)) / F.greatest(F.coalesce(F.sum("_l"), F.lit(0)), F.lit(1))).alias("p")).first().p
    hosts = hosts.select("host", F.col("_l").alias("labelled"), _shrunk(F.col("_b"), F.col("_l"), F.lit(prior), strength).alias("purity"))
    below = save_table(pages.join(hosts, "host").withColumns({"template": F.lit(""), "branch": F.lit(""), "_at": F.lit(0)}), "level")
    made, ended = [below, pages], []
    while not below.isEmpty():  # below: the pages with a segment at _at
        left = F.slice("_segments", F.col("_at") + 1, F.size("_segments"))
        ends = below.groupBy("host", "template").agg(F.min(left).alias("_low"), F.max(left).alias("_high"), F.min(F.size(left)).alias("_short"))
        # what the first and the last of a node's paths have in common, all have; each keeps a segment for the level
        differ = F.array_position(F.zip_with("_low", "_high", lambda x, y: x.eqNullSafe(y)), False)
        shared = F.least(F.when(differ > 0, differ - 1).otherwise(F.size("_low")), F.col("_short") - 1).cast("int")
        rows = below.join(ends.select("host", "template", shared.alias("_shared")), ["host", "template"])
        edge = F.transform(F.slice("_segments", F.col("_at") + 1, F.col("_shared")), lambda x: F.when(x.rlike(IDS), F.lit("/*")).otherwise(F.concat(F.lit("/"), x)))
        moved = {"template": F.concat("template", F.array_join(edge, "")), "_at": F.col("_at") + F.col("_shared")}
        rows = save_table(rows.withColumns(moved).drop("_shared").withColumn("_segment", F.get("_segments", F.col("_at"))), "level")
        counts = save_table(rows.groupBy("host", "template", "_segment").agg(*_labels(bad), F.max("purity").alias("purity")), "segments")
        children = _children(counts, min_support, many, merge_z, strength)
        rest = F.size("_segments") - F.col("_at")
        last = F.col("_child").isNull() | (rest == 1)
        template = F.when(F.col("_child").isNull(), F.concat("template", F.repeat(F.lit("/*"), rest))).otherwise(F.col("_child"))
        found = rows.join(children, ["host", "template", "_segment"], "left").select(
            *(c for c in rows.columns if c not in ("template", "branch", "purity", "_at", "_segment")), template.alias("template"),
            F.coalesce("_branch", "branch").alias("branch"), F.coalesce("_purity", "purity").alias("purity"), (F.col("_at") + 1).alias("_at"), last.alias("_last"),
        )
        found = save_table(found, "level")
        ended.append(found.where("_last").select(*columns))
        below = found.where("not _last").drop("_last")
        made += [rows, counts, children, found]
    whole = ended[0] if ended else below.select(*columns)
    for e in ended[1:]:
        whole = whole.unionByName(e)
    whole = save_table(whole, "templates")
    for t in made:
        drop_table(t)
    return whole


def filter_urls(
    pages: DataFrame, rules: list[tuple[str, str]], *, url: str = "url", labels: DataFrame | None = None, key: str = "page_id",
    reject_at: float = 0.8, min_labels: int = 4, **tree,
) -> DataFrame:
    """One row for each page: key, host, path, rule, verdict, template, branch, purity, decided_by ('rule', 'tree'
    for what the tree rejects or has labels to allow, 'default').

    ``labels`` (key, bad 0/1) adds labelled pages; a page labelled more than once counts as bad if any says so.
    """
    rows = with_rules(page_urls(pages, url, key), rules)
    rows = rows.withColumn("bad", F.when(F.col("action") == "block", 1).when(F.col("action") == "allow", 0))
    if labels is not None:
        given = labels.groupBy(key).agg(F.max("bad").alias("_given"))
        rows = rows.join(given, key, "left").withColumn("bad", F.coalesce("bad", "_given")).drop("_given")
    judged = template_tree(rows, **tree)
    enough = F.col("labelled") >= min_labels
    verdict = F.coalesce(F.col("action"), F.when(enough & (F.col("purity") >= reject_at), F.lit("block")).otherwise(F.lit("allow")))
    by = F.when(F.col("action").isNotNull(), F.lit("rule")).when(enough, F.lit("tree")).otherwise(F.lit("default"))
    return judged.select(key, "host", "path", "rule", verdict.alias("verdict"), "template", "branch", "purity", by.alias("decided_by"))


def page_urls(pages: DataFrame, url: str = "url", key: str = "page_id") -> DataFrame:
    host, path = split_url(F.col(url))
    return pages.select(F.col(key), host.alias("host"), path.alias("path"))
