"""URL functions, filter lists and matching, with their traps."""

import random

import pytest
from reference import fuzzy

from leanarchive.functions import urls
from leanarchive.operators import curation, filterlist, matching, replay


def test_decompose(spark):
    rows = ["https://User@Ads.Example.NET:8080/a/b.js?x=1?y=2#f?z", "http://h/#top?no", "not a url?q=1", None, "https://h"]
    got = urls.decompose(spark.createDataFrame([(u,) for u in rows], "url string")).collect()
    first = got[0]
    assert (first["scheme"], first["host"], first["port"], first["path"], first["basename"], first["query"], first["fragment"], first["stripped"]) == ("https", "ads.example.net", 8080, "/a/b.js", "b.js", "x=1?y=2", "f?z", "https://User@Ads.Example.NET:8080/a/b.js")
    assert got[1]["query"] is None and got[1]["fragment"] == "top?no"
    assert got[2]["host"] is None and got[2]["stripped"] == "not a url"
    assert got[3]["host"] is None and got[3]["stripped"] is None
    assert got[4]["host"] == "h" and got[4]["port"] is None


def test_party(spark):
    rows = [("a.example.com", "example.com", False), ("example.com", "b.example.com", False), ("xexample.com", "example.com", True), ("a.co.uk", "b.co.uk", True), ("x.a.co.uk", "a.co.uk", False), (None, "a.com", False)]
    df = spark.createDataFrame(rows, "host string, page string, want boolean")
    assert all(r["want"] == r["got"] for r in df.withColumn("got", urls.is_third_party(df["host"], df["page"])).collect())


def test_rules(spark):
    rules = [filterlist.Rule("domain", "b.example"), filterlist.Rule("file", "cookie.js"), filterlist.Rule("token", "re.captcha"), filterlist.parse_rule("@@||b.example/keep.js")]
    cases = {"https://b.example/x.js": "domain", "https://S.B.Example/x.js": "domain", "https://ab.example/x.js": None, "https://c.example/d/Cookie.js?v=1": "file", "https://c.example/nocookie.js": None, "https://c.example/RE.CAPTCHA/y.js": "token", "https://c.example/reXcaptcha/y.js": None, "https://b.example/keep.js": None, "nonsense": None}
    got = {r["url"]: r["rule_kind"] for r in filterlist.verdicts(spark.createDataFrame([(u,) for u in cases], "url string"), rules).collect()}
    assert got == {u: k for u, k in cases.items() if k}
    assert filterlist.verdicts(spark.createDataFrame([("https://b.example/",)], "url string"), []).count() == 0


def test_many_tokens(spark):
    rules = [filterlist.Rule("token", f"t{i:04d}x") for i in range(700)]
    urls_df = spark.createDataFrame([("https://h/T0699X/t0003x.js",), ("https://h/none.js",), (None,)], "url string")
    got = [(r["url"], r["rule_id"]) for r in filterlist.verdicts(urls_df, rules).collect()]
    assert got == [("https://h/T0699X/t0003x.js", 3)]


def test_public_syntax():
    text = ["! comment", "[Adblock]", "||ads.example^", "||t.example^$script,third-party", "@@||ads.example^$script", "/banner/*", "x.com##.ad", "x.com#@#.ad", "", "*$image", "||r.example^$redirect=noop.js", "||p.example^$popup"]
    want = [filterlist.Rule("domain", "ads.example"), filterlist.Rule("domain", "t.example", types=("script",), third_party=True), filterlist.Rule("domain", "ads.example", True, types=("script",)), filterlist.Rule("token", "/banner/")]
    assert filterlist.parse_public(text) == want
    path = filterlist.parse_rule("||cdn.example/lib/*.js|$domain=a.com|~b.com")
    assert path.kind == "pattern" and path.literal == "cdn.example/lib/" and path.domains == ("a.com",) and path.not_domains == ("b.com",)
    assert filterlist.parse_rule(r"/ab+c\.js/").literal == ""


def plainly(rule: str, url: str) -> bool:
    """Whether a public-list rule without options matches, sign by sign and without regular expressions."""
    url, rule = url.lower(), rule.lower()
    starts, ends, body = range(len(url) + 1), rule.endswith("|"), rule
    if rule.startswith("||"):
        begin = url.index("://") + 3
        host_end = next((i for i in range(begin, len(url)) if url[i] in "/?#"), len(url))
        starts, body = [begin] + [i + 1 for i in range(begin, host_end) if url[i] in ".@"], rule[2:]
    elif rule.startswith("|"):
        starts, body = [0], rule[1:]
    body = body.removesuffix("|") if ends else body

    def after(places, sign):
        if sign == "*":
            return {i for p in places for i in range(p, len(url) + 1)}
        if sign == "^":
            return {p + 1 for p in places if p < len(url) and not (url[p].isalnum() or url[p] in "_.%-")} | {p for p in places if p >= len(url)}
        return {p + 1 for p in places if p < len(url) and url[p] == sign}

    places = set(starts)
    for sign in body:
        places = after(places, sign)
    return any(p >= len(url) for p in places) if ends else bool(places)


def test_public_rules_match_as_their_signs_say(spark):
    """Rules of every shape on made-up URLs, blocked and saved, against a matcher that knows no regular expressions."""
    r = random.Random(11)
    hosts = ["ads.example.net", "cdn.ads.example.net", "badads.example.net", "ads.example.net.evil.com", "x.org"]
    paths = ["", "/", "/a.js", "/lib/a.js", "/lib/b/track.js", "/x?u=ads.example.net", "/banner/1.png", "/A.JS?v=1", "/track.js-old", ":8080/a.js"]
    urls_ = [f"{scheme}://{h}{p}" for scheme in ("https", "http") for h in hosts for p in paths]
    blocks = ["||ads.example.net^", "||ads.example.net", "||ads.example.net/*/track.js", "/banner/", "^lib^", "|https://x.org", "a.js|", "||example.net^*.js", "||x.org/", "track*old", "||ads.example.net^a.js|", "*lib*b*"]
    allows = ["@@||cdn.ads.example.net^", "@@||ads.example.net/lib/a.js", "@@/lib/*", "@@||ads.example.net^|", "@@|http://"]
    frame = spark.createDataFrame([(u,) for u in urls_], "url string")
    lists = [[b] for b in blocks] + [[*r.sample(blocks, 3), r.choice(allows)] for _ in range(8)]
    for lines in lists:
        want = {u for u in urls_ if any(plainly(x, u) for x in lines if not x.startswith("@@")) and not any(plainly(x[2:], u) for x in lines if x.startswith("@@"))}
        got = {row["url"] for row in filterlist.verdicts(frame, filterlist.parse_public(lines)).collect()}
        assert got == want, (lines, sorted(got ^ want))


def test_public_rules_in_an_automaton(spark, monkeypatch):
    """Many rules go through the automaton with the same result."""
    lines = ["||ads.example.net/*/track.js", "/banner/", "^lib^", r"/b[a-z]+r\//", "@@/lib/a.js"]
    frame = spark.createDataFrame([("https://ads.example.net/x/track.js",), ("https://h/banner/",), ("https://h/lib/b",), ("https://h/lib/a.js",), ("https://h/bar/",)], "url string")
    few = sorted(map(tuple, filterlist.verdicts(frame, filterlist.parse_public(lines)).collect()))
    monkeypatch.setattr(filterlist, "MOST_INLINE_TOKENS", 0)
    assert sorted(map(tuple, filterlist.verdicts(frame, filterlist.parse_public(lines)).collect())) == few and len(few) == 4


def test_cascade_is_closed(spark):
    rows = [(1, 1, None, False), (1, 2, 1, True), (1, 3, 2, False), (1, 4, 3, False), (1, 5, 1, False), (1, 6, 6, False), (1, 7, 99, False), (2, 1, None, True), (2, 2, 1, True), (2, 3, 2, False)]
    flagged = spark.createDataFrame(rows, "snap long, seq int, initiator_seq int, is_filtered boolean")
    got = sorted((r["snap"], r["seq"], r["blocked_by"], r["depth"]) for r in filterlist.cascade(flagged).collect())
    assert got == [(1, 2, 2, 0), (1, 3, 2, 1), (1, 4, 2, 2), (2, 1, 1, 0), (2, 2, 2, 0), (2, 3, 2, 1)]
    deep = spark.createDataFrame([(1, i, i - 1 if i > 1 else None, i == 1) for i in range(1, 8)], "snap long, seq int, initiator_seq int, is_filtered boolean")
    with pytest.raises(ValueError):
        filterlist.cascade(deep, max_depth=3)


def loads(seed):
    r = random.Random(seed)
    word = lambda: "".join(r.choice("ab/?x") for _ in range(r.randrange(1, 7)))
    a = [(p, i, word()) for p in "pq" for i in range(r.randrange(1, 7))]
    b = [(p, i, word()) for p in "pqr" for i in range(r.randrange(0, 7))]
    return a, b


@pytest.mark.parametrize("seed", range(4))
def test_matchers(spark, seed):
    a, b = loads(seed)
    x, y = (spark.createDataFrame(rows, "page string, pos long, url string") for rows in (a, b))
    want = sorted((p, q, c) for p in "pq" for q, c in fuzzy([(i, u) for g, i, u in a if g == p], [(i, u) for g, i, u in b if g == p]))
    n = {}
    for m in matching.MATCHERS:
        got = matching.match(x, y, m).collect()
        taken = [(r["page"], r["crawl_pos"]) for r in got if r["crawl_pos"] is not None]
        assert len(got) == len(a) and len(set(taken)) == len(taken)
        n[m] = len(taken)
        if m == "fuzzy":
            assert sorted(((r["page"], r["req_pos"], r["crawl_pos"]) for r in got), key=str) == sorted(want, key=str)
    bound = sum(min(sum(r[0] == p for r in a), sum(r[0] == p for r in b)) for p in "pq")
    assert n["exact"] <= n["querystrip"] <= n["fuzzy"] == bound


def test_duplicates_are_consumed_in_order(spark):
    x = spark.createDataFrame([("p", 1, "u"), ("p", 2, "u"), ("p", 3, "u")], "page string, pos long, url string")
    y = spark.createDataFrame([("p", 5, "u"), ("p", 7, "u")], "page string, pos long, url string")
    assert sorted(((r["req_pos"], r["crawl_pos"]) for r in matching.match(x, y, "exact").collect()), key=str) == [(1, 5), (2, 7), (3, None)]


def test_random_path_token_needs_fuzzy(spark):
    x = spark.createDataFrame([("p", 1, "https://h/a1b2.js")], "page string, pos long, url string")
    y = spark.createDataFrame([("p", 1, "https://h/c3d4.js")], "page string, pos long, url string")
    assert [matching.match(x, y, m).first()["crawl_pos"] for m in matching.MATCHERS] == [None, None, 1]


def test_proposed_rules(spark):
    f = spark.createDataFrame([(1, 1, True, "js", h, f"https://{h}/{d}{n}.js") for h, d, n in (("bad", "", "a"), ("bad", "", "b"), ("mixed", "", "cookie"), ("other", "", "cookie"), ("mixed", "sdk/", "x"), ("mixed", "", "ok"), ("other", "", "ok2"))], "page long, site long, third_party boolean, ext string, host string, url string")
    bad = {"https://bad/a.js", "https://bad/b.js", "https://mixed/cookie.js", "https://other/cookie.js", "https://mixed/sdk/x.js"}
    judged = f.select("url").distinct().withColumn("nonfunctional", f["url"].isin(*bad))
    got = {(r["kind"], r["value"]) for r in curation.propose_rules(curation.popular_scripts(f), judged).collect()}
    assert got == {("domain", "bad"), ("file", "cookie.js"), ("file", "x.js")}


def test_runs_and_decisions(spark):
    e = spark.createDataFrame([("p", d, n) for d, n in ((1, 2), (2, 2), (5, 3), (6, 3), (9, 3))] + [("q", 1, 0)], "page string, day long, errors long")
    got = {r["page"]: (r["runs"], r["mean_run"]) for r in replay.mean_runs(e).collect()}
    assert got == {"p": (2, 2.5), "q": (1, 1.0)}
    plan = replay.verification_plan(e, 3).drop("nth")
    d = [(r["day"], r["action"], r["filter_enabled_after"]) for r in replay.decide(plan).where("page = 'p'").orderBy("day").collect()]
    assert d == [(1, "crawl", True), (2, "crawl", True), (5, "disable", False), (6, "crawl", False), (9, "crawl", False)]


def test_pixels(spark):
    shots = spark.createDataFrame([(1, [1.0, 2.0], [1.0, 2.0]), (2, [1.0], [1.5]), (3, [1.0], [1.0, 2.0]), (4, None, [1.0]), (5, None, None)], "vec_id long, crawl array<float>, replay array<float>")
    assert {r["vec_id"]: r["same"] for r in replay.visual(shots).collect()} == {1: True, 2: False, 3: False, 4: False, 5: True}


def test_closest_of_odd_urls():
    """Empty, long, missing and repeated URLs and strange signs, against whole distance tables."""
    for seed in range(40):
        r = random.Random(seed)
        word = lambda: "".join(r.choice("ab/?x0123é") for _ in range(r.randrange(r.choice([3, 12, 90]))))  # noqa: B023, E731
        a, b = ([word() for _ in range(r.randrange(12))] for _ in range(2))
        b += a[::3]
        for most in (None, 3, 0):
            got = [None if x is None else x[0] for x in matching.greedy_closest(a, b, most)]
            assert got == [c for _, c in fuzzy(list(enumerate(a)), list(enumerate(b)), most)]
    assert matching.greedy_closest([None, "a"], [None, "b"]) == [None, (1, 1)]


def test_large_pages_match_as_small_ones(spark, monkeypatch):
    """Folded or not, a page's pairs are the same."""
    a, b = loads(9)
    x, y = (spark.createDataFrame(rows, "page string, pos long, url string") for rows in (a, b))
    few = sorted(map(str, matching.match_sides(matching.tagged(x, y), "fuzzy", 3).collect()))
    monkeypatch.setattr(matching, "MOST_FOLDED", 0)
    assert sorted(map(str, matching.match_sides(matching.tagged(x, y), "fuzzy", 3).collect())) == few


def test_closest_of_a_large_page():
    """A page of 6,000 URLs isn't compared pair by pair."""
    import time

    crawled = [f"https://h.example/{'en' if i % 3 else 'de'}/{i * 37}{('', '/', '.html', '?page=2')[i % 4]}" for i in range(6000)]
    began = time.perf_counter()
    got = matching.greedy_closest([f"{u}-m" for u in crawled], crawled)
    assert sorted(x[0] for x in got) == list(range(6000)) and time.perf_counter() - began < 120
