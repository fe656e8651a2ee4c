"""Plain Python references of the engine's methods."""


def covered_bytes(ranges):
    return {b for s, e in ranges for b in range(max(s, 0), e)}


def runs(values):
    """[(start, end)] of maximal runs of consecutive integers."""
    out = []
    for b in sorted(values):
        if out and out[-1][1] == b:
            out[-1][1] = b + 1
        else:
            out.append([b, b + 1])
    return [tuple(r) for r in out]


def sequential_store(needed):
    """needed: (url, hash, start, end, ts, snap). Byte by byte: snapshots in order, each stores what isn't stored."""
    owner = {}
    for url, digest, start, end, ts, snap in sorted(needed, key=lambda r: (r[4], r[5])):
        for b in range(max(start, 0), end):
            owner.setdefault((url, digest, b), (ts, snap))
    records = []
    for (url, digest, b), o in sorted(owner.items()):
        if records and records[-1][:2] == [url, digest] and records[-1][3] == b and records[-1][4] == o:
            records[-1][3] = b + 1
        else:
            records.append([url, digest, b, b + 1, o])
    return [(u, h, s, e, o[1]) for u, h, s, e, o in records]


def levenshtein(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


def fuzzy(asked, crawled, most=None):
    """[(req_pos, crawl_pos or None)]: greedy in request order, ties to the earliest crawled."""
    left, out = sorted(crawled), []
    for pos, url in sorted(asked):
        best = min(left, key=lambda c: (levenshtein(url, c[1]), c[0]), default=None)
        if best is not None and (most is None or levenshtein(url, best[1]) <= most):
            left.remove(best)
            out.append((pos, best[0]))
        else:
            out.append((pos, None))
    return out
