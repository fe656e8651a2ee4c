"""Matching requested URLs to crawled ones: exact, query-stripped and fuzzy; divergence between loads."""

from __future__ import annotations

from math import prod

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructField, StructType

from leanarchive.functions.urls import stripped
from leanarchive.operators.metrics import ratio

MATCHERS = ("exact", "querystrip", "fuzzy")
#: Pairs of a page up to which fuzzy matching compares them in a fold.
MOST_FOLDED = 4096


def tagged(requests: DataFrame, crawled: DataFrame) -> DataFrame:
    """(page, pos, url, side): requests as side "a", crawled URLs as side "b"."""
    sides = [df.select("page", F.col("pos").cast("long").alias("pos"), "url", F.lit(side).alias("side")) for df, side in ((requests, "a"), (crawled, "b"))]
    return sides[0].unionByName(sides[1])


def _by_key(both: DataFrame, matcher: str) -> DataFrame:
    """Both sides meet in one exchange by page: a window numbers each side's URLs of a key, and equal numbers are paired by an aggregate, not a join.

    The pages' own measures group by page afterwards and need no exchange.
    """
    key = F.col("url") if matcher == "exact" else stripped(F.col("url"))
    nth = F.row_number().over(W.partitionBy("page", "key", "side").orderBy("pos"))

    def of(side: str, column: str):
        return F.max(F.when(F.col("side") == side, F.col(column)))

    met = both.select("page", "pos", "url", "side", key.alias("key")).repartition("page").withColumn("nth", nth)
    pairs = met.groupBy("page", "key", "nth").agg(of("a", "pos").alias("req_pos"), of("a", "url").alias("req_url"), of("b", "pos").alias("crawl_pos"), of("b", "url").alias("crawl_url"))
    return pairs.select("page", "req_pos", "req_url", "crawl_pos", "crawl_url", F.when(F.col("crawl_pos").isNotNull(), F.levenshtein("req_url", "crawl_url")).alias("distance"))


def _distances(url: np.ndarray, texts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Edit distances of url to the first sizes[k] codes of each row k of texts: bit-parallel for up to 64 codes, else row by row of the table."""
    m, out = len(url), np.full(len(texts), len(url), dtype=np.int64)
    width = int(sizes.max(initial=0))
    if m > 64:
        at = np.arange(width + 1)
        table = np.tile(at, (len(texts), 1))
        for i, code in enumerate(url.tolist(), 1):
            new = table + 1
            np.minimum(new[:, 1:], table[:, :-1] + (texts[:, :width] != code), out=new[:, 1:])
            new[:, 0] = i
            table = np.minimum.accumulate(new - at, axis=1) + at
        return table[np.arange(len(texts)), sizes]
    if m == 0:
        return sizes.astype(np.int64)
    U = np.uint64
    places = np.zeros(int(max(url.max(), texts.max(initial=0))) + 1, dtype=np.uint64)
    for i, code in enumerate(url.tolist()):
        places[code] |= U(1 << i)
    vp, vn, top = np.full(len(texts), ~U(0)), np.zeros(len(texts), np.uint64), U(m - 1)
    for k in range(width):
        eq = places[texts[:, k]]
        d0 = (((eq & vp) + vp) ^ vp) | eq | vn
        hp, hn = vn | ~(d0 | vp), d0 & vp
        out += np.where(k < sizes, ((hp >> top) & U(1)).astype(np.int64) - ((hn >> top) & U(1)).astype(np.int64), 0)
        hp, hn = (hp << U(1)) | U(1), hn << U(1)
        vp, vn = hn | ~(d0 | hp), hp & d0
    return out


def greedy_closest(asked: list[str | None], crawled: list[str | None], max_distance: int | None = None) -> list[tuple[int, int] | None]:
    """(number of the crawled URL, distance) that each request takes in turn: the closest one left, ties to the earliest; None without one.

    Distances are at least what counts of characters differ by. Crawled URLs
    with equal counts of all but digits are judged together, the rest in the
    order of that bound, until no bound is below the best distance.
    """
    real = [u for u in (*asked, *crawled) if u is not None]
    signs = {c: k for k, c in enumerate(sorted(set().union(*real)))} if real else {}
    coded = [np.array([signs[c] for c in u or ""], dtype=np.int32) for u in crawled]
    sizes = np.array([len(x) for x in coded], dtype=np.int64)
    texts = np.zeros((len(coded), int(sizes.max(initial=0))), dtype=np.int32)
    for k, x in enumerate(coded):
        texts[k, : len(x)] = x
    # signs share 64 classes, ten of them of digits; merging signs only lowers the bound
    kinds = np.array([int(c) if c in "0123456789" else 10 + ord(c) % 54 for c in signs], dtype=np.int64)

    def counts(x: np.ndarray) -> np.ndarray:
        return np.bincount(kinds[x], minlength=64).astype(np.int32) if len(x) else np.zeros(64, np.int32)

    bags = np.array([counts(x) for x in coded], dtype=np.int32).reshape(-1, 64)
    shapes, shape_of = np.unique(bags[:, 10:], axis=0, return_inverse=True)
    shape_of, tens = shape_of.reshape(-1), bags[:, :10].astype(np.int16)
    members = np.split(np.argsort(shape_of, kind="stable"), np.cumsum(np.bincount(shape_of, minlength=len(shapes)))[:-1]) if len(shapes) else []
    left = np.array([u is not None for u in crawled], dtype=bool)
    equal: dict[str, list[int]] = {}
    for k in range(len(crawled) - 1, -1, -1):
        if crawled[k] is not None:
            equal.setdefault(crawled[k], []).append(k)
    most = (1 << 30) if max_distance is None else max_distance
    out: list[tuple[int, int] | None] = []
    for url in asked:
        same = equal.get(url, []) if url is not None else []
        while same and not left[same[-1]]:
            same.pop()
        if same and most >= 0:
            best = (0, same.pop())
        else:
            best = (most + 1, -1)
            if url is not None and left.any():
                code = np.array([signs[c] for c in url], dtype=np.int32)
                bag = counts(code)
                off = bag[10:] - shapes
                more, less = np.maximum(off, 0).sum(axis=1), np.maximum(-off, 0).sum(axis=1)
                far, seen = np.maximum(more, less), -1
                for limit in (3, 7, 15, 31, 1 << 30):
                    near = np.flatnonzero((far > seen) & (far <= min(limit, best[0])))
                    seen = limit
                    rows = np.concatenate([members[k] for k in near]) if len(near) else np.zeros(0, np.int64)
                    rows = rows[left[rows]]
                    digits = bag[:10].astype(np.int16) - tens[rows]
                    own = shape_of[rows]
                    bound = np.maximum(more[own] + np.maximum(digits, 0).sum(axis=1), less[own] + np.maximum(-digits, 0).sum(axis=1))
                    ranks, chunk = bound * len(crawled) + rows, 64
                    while len(ranks):
                        # only what may be closer, or as close and earlier
                        ranks = ranks[ranks < best[0] * len(crawled) + best[1]] if best[1] >= 0 else ranks[ranks < best[0] * len(crawled)]
                        if len(ranks) > chunk:
                            ranks = np.partition(ranks, chunk)
                        head, ranks = np.sort(ranks[:chunk]) % len(crawled), ranks[chunk:]
                        if len(head):
                            d = _distances(code, texts[head], sizes[head])
                            k = np.lexsort((head, d))[0]
                            best = min(best, (int(d[k]), int(head[k])))
                        chunk *= 4
                    if best[0] <= limit:
                        break
        if best[0] > most:
            out.append(None)
        else:
            left[best[1]] = False
            out.append((best[1], best[0]))
    return out


def _fuzzy(both: DataFrame, max_distance: int | None) -> DataFrame:
    """Each page's requests in order take the closest URL left, ties to the earliest; a page is a row.

    Pages of up to MOST_FOLDED pairs are a row-local fold: distances stop at the
    best one so far, URLs whose lengths differ by as much are skipped, and after
    an equal URL no more are compared. Larger ones go through greedy_closest.
    """

    def urls_of(side: str):
        return F.array_sort(F.collect_list(F.when(F.col("side") == side, F.struct("pos", "url"))))

    pages = both.groupBy("page").agg(urls_of("a").alias("asked"), urls_of("b").alias("left"))
    most = (1 << 30) if max_distance is None else max_distance + 1
    closest = f"""aggregate(acc.left, named_struct('d', {most}, 'pos', cast(null as bigint), 'url', cast(null as string)),
        (best, c) -> if(best.d <= abs(length(r.url) - length(c.url)), best,
          transform(array(levenshtein(r.url, c.url, best.d - 1)), d -> if(d >= 0, named_struct('d', d, 'pos', c.pos, 'url', c.url), best))[0]))"""
    step = f"""aggregate(asked,
        named_struct('left', left, 'out', cast(array() as array<struct<req_pos:bigint,req_url:string,crawl_pos:bigint,crawl_url:string,distance:int>>)),
        (acc, r) -> transform(array({closest}), best ->
          named_struct('left', if(best.pos is null, acc.left, filter(acc.left, c -> c.pos <> best.pos)),
            'out', array_append(acc.out, named_struct('req_pos', r.pos, 'req_url', r.url, 'crawl_pos', best.pos, 'crawl_url', best.url, 'distance', if(best.pos is null, null, best.d)))))[0],
        acc -> concat(acc.out, transform(acc.left, c -> named_struct('req_pos', cast(null as bigint), 'req_url', cast(null as string), 'crawl_pos', c.pos, 'crawl_url', c.url, 'distance', cast(null as int)))))"""
    few = F.size("asked").cast("long") * F.size("left") <= MOST_FOLDED
    schema = both.select("page", F.col("pos").alias("req_pos"), F.col("url").alias("req_url"), F.col("pos").alias("crawl_pos"), F.col("url").alias("crawl_url"), F.lit(None).cast("int").alias("distance")).schema
    schema = StructType([StructField(f.name, f.dataType, True) for f in schema])
    kinds = to_arrow_schema(schema)

    def run(batches):
        for batch in batches:
            for page, asked, crawled in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                taken = greedy_closest([x["url"] for x in asked], [x["url"] for x in crawled], max_distance)
                rows = [(page, x["pos"], x["url"], *((None, None, None) if t is None else (crawled[t[0]]["pos"], crawled[t[0]]["url"], t[1]))) for x, t in zip(asked, taken, strict=True)]
                used = {t[0] for t in taken if t is not None}
                rows += [(page, None, None, x["pos"], x["url"], None) for k, x in enumerate(crawled) if k not in used]
                for at in range(0, len(rows), 50_000):
                    yield pa.RecordBatch.from_arrays([pa.array(c, type=f.type) for c, f in zip(zip(*rows[at : at + 50_000], strict=True), kinds, strict=True)], names=kinds.names)

    # a large page has nothing to fold, in whatever order Spark evaluates the filter and the fold
    small = pages.where(few).select("page", *[F.when(few, F.col(c)).alias(c) for c in ("asked", "left")])
    return small.select("page", F.inline(F.expr(step))).unionByName(pages.where(~few).mapInArrow(run, schema))


def match_sides(both: DataFrame, matcher: str = "querystrip", max_distance: int | None = None) -> DataFrame:
    """As match, of rows of both sides (see tagged), with crawled URLs that no request took as rows without request."""
    if matcher not in MATCHERS:
        raise ValueError(matcher)
    return _fuzzy(both, max_distance) if matcher == "fuzzy" else _by_key(both, matcher)


def page_measures(matched: DataFrame) -> DataFrame:
    """(page, requests, failed, failed_fraction, stored, unused, unused_fraction) of match_sides rows; fractions are null without a denominator."""
    asked, stored = F.col("req_pos").isNotNull(), F.col("crawl_pos").isNotNull()
    sums = matched.groupBy("page").agg(F.count_if(asked).alias("requests"), F.count_if(asked & ~stored).alias("failed"), F.count_if(stored).alias("stored"), F.count_if(stored & ~asked).alias("unused"))
    return sums.withColumns({"failed_fraction": ratio(F.col("failed"), F.col("requests")), "unused_fraction": ratio(F.col("unused"), F.col("stored"))})


def match(requests: DataFrame, crawled: DataFrame, matcher: str = "querystrip", max_distance: int | None = None, exact_first: bool = False) -> DataFrame:
    """(page, req_pos, req_url, crawl_pos, crawl_url, distance) of every request; unmatched ones with nulls.

    In request order, each crawled URL is used at most once. Equal keys match
    the k-th request to the k-th crawled URL; fuzzy takes the smallest edit
    distance among URLs not used yet, without a cut-off unless max_distance.
    exact_first leaves only requests without an equal URL to the costlier
    matcher. pos is unique in a page and side.
    """
    if matcher not in MATCHERS:
        raise ValueError(matcher)
    if exact_first and matcher != "exact":
        first = _by_key(tagged(requests, crawled), "exact")
        done = first.where("req_pos is not null and crawl_pos is not null")
        rest_a = requests.join(done.select("page", F.col("req_pos").alias("pos")), ["page", "pos"], "left_anti")
        rest_b = crawled.join(done.select("page", F.col("crawl_pos").alias("pos")), ["page", "pos"], "left_anti")
        return done.unionByName(match(rest_a, rest_b, matcher, max_distance))
    return match_sides(tagged(requests, crawled), matcher, max_distance).where("req_pos is not null")


def unmatched(matched: DataFrame) -> DataFrame:
    """(page, requests, failed, fraction) of each page with requests."""
    return matched.groupBy("page").agg(F.count("*").alias("requests"), F.count_if(F.col("crawl_pos").isNull()).alias("failed")).withColumn("fraction", ratio(F.col("failed"), F.col("requests")))


def failed_bytes(requests: DataFrame, matched: DataFrame) -> DataFrame:
    """(page, bytes, failed_bytes, fraction) by the sizes of requested resources."""
    hit = matched.where("crawl_pos is null").select("page", F.col("req_pos").alias("pos"), F.lit(True).alias("failed"))
    each = requests.join(hit, ["page", "pos"], "left")
    sums = each.groupBy("page").agg(F.sum("len").alias("bytes"), F.coalesce(F.sum(F.when(F.col("failed"), F.col("len"))), F.lit(0).cast("long")).alias("failed_bytes"))
    return sums.withColumn("fraction", ratio(F.col("failed_bytes"), F.col("bytes")))


def any_diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """(page, differs): whether two loads asked for different multisets of URLs."""
    x = a.groupBy("page", "url").agg(F.count("*").alias("n"))
    y = b.groupBy("page", "url").agg(F.count("*").alias("m"))
    both = x.join(y, ["page", "url"], "full_outer")
    return both.groupBy("page").agg(F.bool_or(~F.col("n").eqNullSafe(F.col("m"))).alias("differs"))


def count_gap(requests: DataFrame, crawled: DataFrame) -> DataFrame:
    """(page, requests, crawled, gap) of pages in either load."""
    a = requests.groupBy("page").agg(F.count("*").alias("requests"))
    b = crawled.groupBy("page").agg(F.count("*").alias("crawled"))
    zero = F.lit(0).cast("long")
    both = a.join(b, "page", "full_outer").select("page", F.coalesce("requests", zero).alias("requests"), F.coalesce("crawled", zero).alias("crawled"))
    return both.withColumn("gap", F.col("requests") - F.col("crawled"))


def exhaustive_cost(domain_sizes: list[int]) -> int:
    """Loads that crawling a page under every combination of its nondeterministic values would take."""
    return prod(domain_sizes)
