"""Event handlers: enumeration, triage, what works on an archived page, and state dependence between them."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from leanarchive.operators import ranges
from leanarchive.sources.shared import written

#: Attribute words that hint at navigational or informational elements.
KEYWORDS = ("menu", "navbar", "slider", "carousel", "dropdown", "nav", "tab", "accordion", "toggle", "collapse", "gallery", "scroll", "tooltip")
DEFAULT_INPUTS = {"click": "0,0", "view": "0,0", "signup": "", "purchase": ""}
USER_INPUT = ("click", "signup", "purchase")


def firing_plan(access: DataFrame) -> DataFrame:
    """(page, handler, action, input): every handler once, with default input values."""
    inputs = F.create_map(*[F.lit(x) for pair in DEFAULT_INPUTS.items() for x in pair])
    return access.select("page", "handler", "action").distinct().withColumn("input", F.coalesce(F.try_element_at(inputs, F.col("action")), F.lit("")))


def by_keyword(nodes: DataFrame, attributes: str = "attributes", keywords: Sequence[str] = KEYWORDS) -> DataFrame:
    """nodes (with a map of attributes) with hinted: whether any value holds a keyword."""
    return nodes.withColumn("hinted", F.coalesce(F.exists(F.map_values(attributes), lambda v: F.lower(v).rlike("|".join(keywords))), F.lit(False)))


def interaction_class(action: Column) -> Column:
    """navigational, informational or transactional."""
    return F.when(action == "click", "navigational").when(action == "view", "informational").otherwise("transactional")


def archive_functional(access: DataFrame) -> DataFrame:
    """access with works: handlers on INPUT or FORM nodes with an action talk to the origin and don't; a FORM without action does."""
    return access.withColumn("works", ~(F.col("tag").isin("INPUT", "FORM") & F.col("has_action")))


def counts(access: DataFrame) -> DataFrame:
    """(page, live, archived): distinct handlers."""
    each = archive_functional(access).groupBy("page", "handler").agg(F.bool_and("works").alias("works"))
    return each.groupBy("page").agg(F.count("*").alias("live"), F.count_if("works").alias("archived"))


def input_sensitive(access: DataFrame) -> DataFrame:
    """(page, handler, works): handlers of user input that run any branch; their input may steer it."""
    each = archive_functional(access).where(F.col("action").isin(*USER_INPUT))
    return each.groupBy("page", "handler").agg(F.bool_or("in_branch").alias("branches"), F.bool_and("works").alias("works")).where("branches").drop("branches")


def api_use(access: DataFrame) -> DataFrame:
    """(page, date, random): archive-functional handlers that call those APIs."""
    used = archive_functional(access).where("works and api is not null").select("page", "handler", "api").distinct()
    return used.groupBy("page").pivot("api", ["date", "random"]).agg(F.count(F.lit(1))).na.fill(0, ["date", "random"])


def rw_pairs(access: DataFrame, branch_only: bool = False, include_self: bool = True) -> DataFrame:
    """(page, writer, reader, branch): handlers of which one reads what the other writes; branch: some such read reaches a branch.

    Accesses are distinct before the join, so a pair costs at most its distinct
    keys: a page's handlers, not its events.
    """
    each = access.select("page", "handler", "key", "mode", "in_branch").groupBy("page", "handler", "key", "mode").agg(F.bool_or("in_branch").alias("in_branch"))
    w = each.where("mode = 'write'").select("page", "key", F.col("handler").alias("writer"))
    r = each.where("mode = 'read'").select("page", "key", F.col("handler").alias("reader"), "in_branch")
    pairs = w.join(r, ["page", "key"]).groupBy("page", "writer", "reader").agg(F.bool_or("in_branch").alias("branch"))
    if not include_self:
        pairs = pairs.where("writer <> reader")
    return pairs.where("branch") if branch_only else pairs


def dependence_edges(access: DataFrame) -> DataFrame:
    """(page, src, dst): a handler's write to a key feeds handlers that read it."""
    return rw_pairs(access, include_self=False).select("page", F.col("writer").alias("src"), F.col("reader").alias("dst"))


def reachable(edges: DataFrame, roots: DataFrame, max_rounds: int = 64) -> DataFrame:
    """(page, node, depth): nodes reachable from roots (page, node), with the fewest steps. Cycles end when nothing is new."""
    seen = frontier = written(roots.select("page", "node").distinct().withColumn("depth", F.lit(0)), "reached")
    step = edges.select("page", F.col("src").alias("node"), "dst").distinct()
    for depth in range(1, max_rounds + 1):
        near = frontier.select("page", "node").join(step, ["page", "node"]).select("page", F.col("dst").alias("node")).distinct()
        frontier = written(near.join(seen.select("page", "node"), ["page", "node"], "left_anti").withColumn("depth", F.lit(depth)), "reached")
        if frontier.isEmpty():
            return seen
        seen = seen.unionByName(frontier)
    raise ValueError(f"not closed after {max_rounds} rounds")


def reaches_branch(access: DataFrame, source: Column) -> DataFrame:
    """(page, handler): handlers with a branch that data of `source` accesses may reach: a sound over-approximation of path exploration."""
    roots = access.where(source).select("page", F.col("handler").alias("node")).distinct()
    reached = reachable(dependence_edges(access), roots).select("page", F.col("node").alias("handler"))
    return access.where("in_branch").select("page", "handler").distinct().join(reached, ["page", "handler"], "left_semi")


def resolve_aliases(assignments: DataFrame, max_rounds: int = 16) -> DataFrame:
    """(page, alias, root): what each name stands for after chains of plain assignments (page, alias, target)."""
    now = written(assignments.select("page", "alias", F.col("target").alias("root")).distinct(), "aliases")
    for _ in range(max_rounds):
        more = now.alias("a").join(now.alias("b"), (F.col("a.page") == F.col("b.page")) & (F.col("a.root") == F.col("b.alias")) & (F.col("a.alias") != F.col("b.root")), "left")
        new = written(more.select("a.page", "a.alias", F.coalesce("b.root", "a.root").alias("root")).distinct(), "aliases")
        if new.exceptAll(now).isEmpty():
            return new
        now = new
    return now


def heap(access: DataFrame, scopes: Sequence[str] | None = ("shared",)) -> DataFrame:
    """(page, handlers, preserved): handlers whose every key is in a captured scope (None: all scopes)."""
    scope = F.substring_index("key", ":", 1)
    captured = F.lit(True) if scopes is None else scope.isin(*scopes)
    each = access.groupBy("page", "handler").agg(F.bool_and(captured).alias("ok"))
    return each.groupBy("page").agg(F.count("*").alias("handlers"), F.count_if("ok").alias("preserved"))


def preserved(needs: DataFrame, stored: DataFrame) -> DataFrame:
    """(snap, seq, kind, works): whether stored ranges cover all code that each handler needs.

    needs: snap, seq, kind, url, hash, start, end; stored: url, hash, start, end.
    """
    held = ranges.union(stored.select("url", "hash", "start", "end")).withColumnsRenamed({"start": "from", "end": "to"})
    asked = needs.select("url", "hash", "start", "end").distinct()
    inside = (F.col("from") <= F.col("start")) & (F.col("to") >= F.col("end"))
    met = asked.join(held, ["url", "hash"], "left").groupBy("url", "hash", "start", "end").agg(F.bool_or(F.coalesce(inside, F.lit(False))).alias("ok"))
    return needs.join(met, ["url", "hash", "start", "end"]).groupBy("snap", "seq", "kind").agg(F.bool_and("ok").alias("works"))
