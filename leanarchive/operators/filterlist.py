"""URL filter lists: rules, public-list syntax, verdicts and their cascade."""

from __future__ import annotations

import re
from collections.abc import Iterable, Sequence
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from leanarchive.functions import automaton
from leanarchive.functions.urls import decompose, host_suffixes
from leanarchive.sources.shared import written


@dataclass(frozen=True)
class Rule:
    """kind: domain (host or a parent of it), file (whole basename), token (literal anywhere in the URL) or pattern (regular expression); any case.

    allow: what matches stays, whatever else matches. types and not_types:
    resource types the rule is or isn't for (none: all); third_party: only for
    such fetches, or only for others; domains and not_domains: hosts of pages,
    or parents of them, on which the rule acts or doesn't.
    """

    kind: str
    value: str
    allow: bool = False
    types: tuple[str, ...] = ()
    not_types: tuple[str, ...] = ()
    third_party: bool | None = None
    domains: tuple[str, ...] = ()
    not_domains: tuple[str, ...] = ()

    @property
    def optional(self) -> bool:
        return bool(self.types or self.not_types or self.domains or self.not_domains) or self.third_party is not None

    @property
    def literal(self) -> str:
        """A text that every URL the rule matches holds; empty if none is known."""
        if self.kind == "token":
            return self.value.lower()
        if self.kind != "pattern" or re.search(r"[|?+{]", self.value.replace(ANCHOR, "").replace(SEPARATOR, "").replace(".*", "")):
            return ""
        parts = self.value.replace(ANCHOR, "\0").replace(SEPARATOR, "\0").replace(".*", "\0").strip("^$").split("\0")
        parts = [re.sub(r"\\(.)", r"\1", x) for x in parts if not re.search(r"(?<!\\)[\[\]().*^$]|\\[a-z0-9]", x)]
        return max(parts, key=len, default="").lower()


#: What || and ^ of public lists stand for, in URLs in lower case.
ANCHOR, SEPARATOR = r"^[a-z][a-z0-9+.-]*://(?:[^/?#]*[.@])?", r"(?:[^a-z0-9_.%-]|$)"
# Resource types of public lists, and the types of file extensions.
TYPES = ("script", "stylesheet", "image", "font", "media", "object", "xmlhttprequest", "subdocument", "websocket", "ping", "other")
EXTENSION_TYPES = {"js": "script", "css": "stylesheet", "jpg": "image", "png": "image", "gif": "image", "woff": "font", "mp4": "media", "html": "subdocument"}
#: Options that change nothing about which URLs a rule is for.
NEUTRAL = ("important", "match-case", "all")


#: Stand-in lists of the experiments, in the shape of a curated list and of a public block list.
CURATED = (Rule("domain", "provider3.example.net"), Rule("domain", "provider14.example.net"), Rule("file", "hot-plate.js"), Rule("file", "red-widget.js"), Rule("file", "small-widget.js"), Rule("token", "promo-sdk"))
PUBLIC_TEXT = """! ads and analytics
||provider7.example.net^
||provider18.example.net^$script,third-party
/old-rod.
"""
MOST_INLINE_TOKENS = 500
SCOPES = ("third_party_js", "third_party_any", "any")


def _options(text: str) -> dict | None:
    """Fields of a rule for options after $; None if they make it something else than a rule for resources."""
    out = {"types": [], "not_types": [], "third_party": None, "domains": [], "not_domains": []}
    for option in filter(None, text.split(",")):
        name, _, value = option.partition("=")
        off, name = name.startswith("~"), name.removeprefix("~")
        if name in ("third-party", "3p", "first-party", "1p"):
            out["third_party"] = (name in ("third-party", "3p")) != off
        elif name in ("domain", "from"):
            for host in filter(None, value.lower().split("|")):
                out["not_domains" if host.startswith("~") else "domains"].append(host.removeprefix("~"))
        elif name in TYPES:
            out["not_types" if off else "types"].append(name)
        elif name not in NEUTRAL:
            return None
    return {k: tuple(v) if isinstance(v, list) else v for k, v in out.items()}


def parse_rule(line: str) -> Rule | None:
    """The rule of one public-list line, None for comments, element hiding and rules that aren't for resources."""
    text = line.strip()
    if not text or text[0] in "![" or re.search(r"#[@?$%]*#", text):
        return None
    allow, text = text.startswith("@@"), text.removeprefix("@@")
    found = re.search(r"\$([a-z0-9~,=.|*_-]+)$", text, re.IGNORECASE)
    if len(text) > 1 and text[0] == "/" and text[-1] == "/":
        found = None
    fields = _options(found[1]) if found else {}
    body = (text[: found.start()] if found else text).strip()
    if fields is None or not body.strip("*^|"):
        return None
    if len(body) > 2 and body[0] == "/" and body[-1] == "/":
        return Rule("pattern", f"(?i){body[1:-1]}", allow, **fields)
    body = body.lower()
    if m := re.fullmatch(r"\|\|([a-z0-9.-]+)\^\*?", body):
        return Rule("domain", m[1].strip("."), allow, **fields)
    plain = body.strip("*")
    if not re.search(r"[*^|]", plain):
        return Rule("token", plain, allow, **fields)
    begin = ANCHOR if body.startswith("||") else "^" if body.startswith("|") else ""
    end, inner = "$" if body.endswith("|") else "", body.strip("|")
    inner = inner.strip("*") if not begin and not end else inner.rstrip("*") if not end else inner
    return Rule("pattern", begin + "".join(".*" if c == "*" else SEPARATOR if c == "^" else re.escape(c) for c in inner) + end, allow, **fields)


def parse_public(lines: Iterable[str]) -> list[Rule]:
    """Rules of public-list lines: ||host^ and plain text as domain and token rules, whatever has anchors, separators or wildcards inside as patterns.

    @@ lines become rules that allow. Types, parties and page domains after $
    go along; lines with other options that redirect or rewrite are skipped.
    """
    return [rule for line in lines if (rule := parse_rule(line)) is not None]


def variant(name: str) -> list[Rule]:
    """none, curated, public or curated+public."""
    lists = {"none": [], "curated": list(CURATED), "public": parse_public(PUBLIC_TEXT.splitlines())}
    return [rule for part in name.split("+") for rule in lists[part]]


def rules_frame(spark: SparkSession, rules: Iterable[Rule]) -> DataFrame:
    """The rules in the order of the list, one row each; rules are few by nature, this is their proven bound for broadcasts."""
    rows = [(i, r.kind, r.value if r.kind == "pattern" else r.value.lower(), r.allow, list(r.types), list(r.not_types), r.third_party, list(r.domains), list(r.not_domains)) for i, r in enumerate(rules)]
    return spark.createDataFrame(rows, "rule_id int, kind string, value string, allow boolean, types array<string>, not_types array<string>, party boolean, domains array<string>, not_domains array<string>")


def _candidates(url: Column, literals: list[tuple[int, str]]) -> Column:
    """Numbers of the rules whose literal text a URL in lower case holds; rules without one always."""
    if len(literals) <= MOST_INLINE_TOKENS:
        return F.array_compact(F.array(*[F.when(F.contains(url, F.lit(v)), F.lit(i)) if v else F.lit(i) for i, v in literals]))
    numbers = F.array(*[F.lit(i) for i, _ in literals])
    found = F.transform(automaton.matches(url, [v for _, v in literals]), lambda k: F.element_at(numbers, k + 1))
    return F.concat(found, F.array(*[F.lit(i) for i, v in literals if not v]).cast("array<int>"))


def context_of(rules: list[Rule], columns: Sequence[str]) -> list[str]:
    """Columns of fetches on which verdicts depend: the URL, and what options ask for as far as it is there."""
    return ["url"] + ([c for c in ("ext", "third_party", "page_host") if c in columns] if any(r.optional for r in rules) else [])


def verdicts(urls: DataFrame, rules: list[Rule]) -> DataFrame:
    """(url, rule_id, rule_kind) of each distinct URL that some rule matches and no rule allows.

    Where rules have options, each distinct (url, ext, third_party, page_host)
    is judged, with those columns in the result. Without them fetches count as
    third-party scripts of an unknown page, on which rules for single pages'
    domains don't act. Domain and file rules are one broadcast hash join on the
    URL's host suffixes and basename. Of tokens and patterns those are tried
    whose literal text the URL holds: one scan up to MOST_INLINE_TOKENS of them,
    an automaton in Arrow batches beyond. Domain goes before file before token
    before pattern, then the earlier rule.
    """
    spark, context = urls.sparkSession, context_of(rules, urls.columns)
    known = decompose(urls.select(*context).distinct())
    table = F.broadcast(rules_frame(spark, rules))
    keys = F.concat(F.transform(host_suffixes(F.col("host")), lambda s: F.struct(F.lit("domain").alias("kind"), s.alias("value"))), F.array(F.struct(F.lit("file").alias("kind"), F.lower("basename").alias("value"))))
    hits = known.select(*context, F.explode(keys).alias("key")).select(*context, "key.*").join(table, ["kind", "value"])
    literals = [(i, r.literal) for i, r in enumerate(rules) if r.kind in ("token", "pattern")]
    if literals:
        tried = known.select(*context, F.explode(_candidates(F.lower("url"), literals)).alias("rule_id")).join(table, "rule_id")
        hits = hits.unionByName(tried.where((F.col("kind") == "token") | F.expr("lower(url) rlike value")))
    if len(context) > 1:
        kinds = F.create_map(*[F.lit(x) for pair in EXTENSION_TYPES.items() for x in pair])
        kind = F.coalesce(F.try_element_at(kinds, F.col("ext")), F.lit("other")) if "ext" in context else F.lit("script")
        party = F.coalesce("third_party", F.lit(True)) if "third_party" in context else F.lit(True)
        pages = host_suffixes(F.coalesce(F.lower("page_host"), F.lit(""))) if "page_host" in context else F.array(F.lit(""))
        hits = hits.where(
            ((F.size("types") == 0) | F.array_contains("types", kind)) & ~F.array_contains("not_types", kind) & (F.col("party").isNull() | (F.col("party") == party))
            & ((F.size("domains") == 0) | F.arrays_overlap("domains", pages)) & ~F.arrays_overlap("not_domains", pages)
        )
    else:
        hits = hits.where((F.size("domains") == 0) & F.coalesce("party", F.lit(True)) & ((F.size("types") == 0) | F.array_contains("types", "script")) & ~F.array_contains("not_types", "script"))
    order = F.when(F.col("kind") == "domain", 1).when(F.col("kind") == "file", 2).when(F.col("kind") == "token", 3).otherwise(4)
    best = hits.groupBy(*context).agg(F.min(F.when(~F.col("allow"), F.struct(order.alias("p"), "rule_id", "kind"))).alias("b"), F.bool_or("allow").alias("allowed"))
    return best.where("b is not null and not allowed").select(*context, F.col("b.rule_id").alias("rule_id"), F.col("b.kind").alias("rule_kind"))


def apply(fetches: DataFrame, rules: list[Rule], scope: str = "third_party_js", mode: str = "flag") -> DataFrame:
    """Fetches with is_filtered, rule_id and rule_kind, or without the filtered ones (mode "drop").

    scope: third_party_js, third_party_any or any. Rules are judged on distinct
    URLs of the scope (see verdicts for what options read); an empty list keeps
    everything; first-party fetches are never filtered in the first two scopes.
    """
    inside = {"third_party_js": F.col("third_party") & (F.col("ext") == "js"), "third_party_any": F.col("third_party"), "any": F.lit(True)}[scope]
    context = context_of(rules, fetches.columns)
    judged = verdicts(fetches.where(inside), rules).withColumnsRenamed({c: f"judged_{c}" for c in context})
    same = reduce(lambda a, b: a & b, [F.col(c).eqNullSafe(F.col(f"judged_{c}")) for c in context[1:]], F.col("url") == F.col("judged_url"))
    joined = fetches.join(judged, same & inside, "left").withColumn("is_filtered", F.col("judged_url").isNotNull()).drop(*[f"judged_{c}" for c in context])
    return joined if mode == "flag" else joined.where(~F.col("is_filtered")).drop("is_filtered", "rule_id", "rule_kind")


def cascade(flagged: DataFrame, max_depth: int = 16) -> DataFrame:
    """(snap, seq, blocked_by, depth) of every fetch that doesn't happen: filtered ones (depth 0) and whatever they would have fetched.

    blocked_by is the nearest filtered ancestor. Fetches that initiate
    themselves or whose initiator is missing are roots. Each round joins the
    last frontier only; more than max_depth rounds raise.
    """
    tree = flagged.select("snap", "seq", F.when(F.col("initiator_seq") != F.col("seq"), F.col("initiator_seq")).alias("up"), "is_filtered")
    tree = written(tree, "initiators")
    blocked = frontier = written(tree.where("is_filtered").select("snap", "seq", F.col("seq").alias("blocked_by"), F.lit(0).alias("depth")), "blocked")
    for depth in range(1, max_depth + 2):
        below = frontier.select("snap", F.col("seq").alias("up"), "blocked_by")
        frontier = written(tree.where(~F.col("is_filtered")).join(below, ["snap", "up"]).select("snap", "seq", "blocked_by", F.lit(depth).alias("depth")), "blocked")
        if frontier.isEmpty():
            return blocked
        if depth > max_depth:
            raise ValueError(f"initiators nest deeper than {max_depth}")
        blocked = blocked.unionByName(frontier)
    return blocked
