"""Script tokeniser, instrumentation, page markup, handlers and graphs."""

from pyspark.sql import functions as F

from leanarchive.functions import jsparse, pagehtml
from leanarchive.operators import crawlcost, handlers, matching

SRC = """var a = window; /* function no() {} */
function outer(x, y) {
  var t = "}{ function q() {}", r = /[}/]{2}/g; let b = `${x} }`;
  const inner = (z) => { return x + z + t + shared; };
  node.onclick = function () { inner(b); track(a.innerHeight / 2); };
  return inner(y);
}
outer(1, 2);
"""


def test_functions_and_scopes():
    fns = jsparse.functions(SRC)
    assert [(f.name, f.parent) for f in fns] == [("outer", -1), ("inner", 0), ("onclick", 0)]
    assert all(SRC[f.start : f.end].rstrip(";").endswith("}") for f in fns)
    found = {(fn, name): kind for fn, name, kind in jsparse.scopes(SRC)}
    assert found[(1, "z")] == "local" and found[(1, "x")] == found[(1, "t")] == found[(2, "b")] == "closure"
    assert found[(0, "b")] == "block" and found[(0, "x")] == "local" and found[(1, "shared")] == "global" and found[(2, "a")] == "closure" or found[(2, "a")] == "global"
    assert [n for n, _ in jsparse.calls(SRC)] == ["inner", "track", "inner", "outer"]
    assert jsparse.aliases("var a = window; b = a; c = f(a);") == [("a", "window"), ("b", "a")]


MODERN = """class A { constructor(x) { this.x = x; } get y() { return this.x + total; } static async *gen(a) { yield a; } ["k" + 1](z) { if (z) { go(z) } } }
var o = { m(p) { return p }, 'n'() { while (q()) { } }, g: (a) => a + 1, h: x => ({ v: x }) };
var é = "ü"; [1].map(v => v * 2, 3); var k = a => b => a + b;"""


def test_methods_and_arrows_without_blocks():
    fns = jsparse.functions(MODERN)
    assert [f.name for f in fns] == ["constructor", "y", "gen", "", "m", "n", "g", "h", "", "k", ""] and fns[10].parent == 9
    used = jsparse.state_of(MODERN)
    assert used[1] == ["global:total"] and used[10] == ["arg:b", "closure:a"] and used[4] == ["arg:p"]
    assert jsparse.state_of("function f(n) { return document.body.innerHTML + n }")[0] == ["arg:n", "dom:document", "dom:innerHTML"]
    for probed in (jsparse.light, jsparse.heavy):
        once = probed(MODERN)
        assert once.count("/*probe*/") == 11 + 5 and probed(once) == once and jsparse.strip_probes(once) == MODERN and len(jsparse.functions(once)) == 11
    raw = MODERN.encode()
    for (_, a, b), f in zip(jsparse.byte_ranges(MODERN), fns, strict=True):
        assert raw[a:b].decode() == MODERN[f.start : f.end]
    assert jsparse.byte_ranges("function f( {ü") == [(-1, 0, 15)]


def test_unparseable_scripts():
    assert jsparse.functions("function f( {") is None and jsparse.functions("var s = 'open") is None
    assert jsparse.light("function f( {") == "function f( {"


def test_probes():
    once = jsparse.light(SRC)
    assert once.count("__ran(") == 3 and jsparse.light(once) == once and jsparse.strip_probes(once) == SRC
    deep = jsparse.heavy(SRC)
    assert jsparse.heavy(deep) == deep and jsparse.strip_probes(deep) == SRC and "'global:shared'" in deep


def test_markup(spark):
    page = """<html><head lang=en><script>var t="</p>";go()</script><style>p{}</style></head><body onload="x()"><a href="/m" class="navbar">m</a><img src='https://h/i.png'><script src=a.js></script><p>cut"""
    kinds = [k for k, _, _ in pagehtml.resources_of(page)]
    assert kinds.count("script") == 2 and kinds.count("link") == 3 and kinds.count("handler") == 1 and ("script", "script", 'var t="</p>";go()') in list(pagehtml.resources_of(page))
    assert list(pagehtml.resources_of("")) == [] and ("script", "script", "open") in list(pagehtml.resources_of("<script>open"))
    df = spark.createDataFrame([(1, page), (2, "no head"), (3, None)], "page_id long, html string")
    out = {r["page_id"]: r["h"] for r in df.withColumn("h", pagehtml.inject_head(F.col("html"), "pin('$1');")).collect()}
    assert out[1].startswith("<html><head lang=en><script>pin('$1');</script><script>") and out[2].startswith("<script>pin") and out[3] is None
    rewritten = df.select(pagehtml.rewrite_urls(F.col("html"), "https://arc/web", "2020").alias("h")).first()["h"]
    assert 'href="https://arc/web/2020//m"' in rewritten
    assert pagehtml.resources(df).where("page_id = 3").count() == 0


def access(spark, rows):
    return spark.createDataFrame(rows, "page long, handler string, key string, mode string, in_branch boolean, tag string, has_action boolean, api string, action string")


def test_dependence(spark):
    a = access(spark, [(1, "w", "k", "write", False, "DIV", False, None, "view"), (1, "r", "k", "read", True, "DIV", False, None, "view"), (1, "s", "m", "write", False, "A", False, None, "click"), (1, "s", "m", "read", False, "A", False, None, "click"), (2, "w", "k", "write", True, "FORM", True, None, "signup"), (2, "r", "j", "read", True, "FORM", False, None, "signup")])
    got = {(r["page"], r["writer"], r["reader"], r["branch"]) for r in handlers.rw_pairs(a).collect()}
    assert got == {(1, "w", "r", True), (1, "s", "s", False)}
    assert handlers.rw_pairs(a, branch_only=True, include_self=False).count() == 1
    works = {(r["page"], r["handler"]): r["works"] for r in handlers.archive_functional(a).collect()}
    assert works[(2, "w")] is False and works[(2, "r")] is True


def test_reachability_ends_on_cycles(spark):
    edges = spark.createDataFrame([(1, "a", "b"), (1, "b", "c"), (1, "c", "a"), (1, "d", "e"), (2, "a", "z")], "page long, src string, dst string")
    roots = spark.createDataFrame([(1, "a")], "page long, node string")
    assert sorted((r["node"], r["depth"]) for r in handlers.reachable(edges, roots).collect()) == [("a", 0), ("b", 1), ("c", 2)]
    names = spark.createDataFrame([(1, "a", "window"), (1, "b", "a"), (1, "c", "b"), (1, "x", "y"), (1, "y", "x")], "page long, alias string, target string")
    got = {r["alias"]: r["root"] for r in handlers.resolve_aliases(names).where("alias in ('a', 'b', 'c')").collect()}
    assert got == {"a": "window", "b": "window", "c": "window"}


def test_costs():
    assert crawlcost.servers(crawlcost.reference("fast")) == 900 and crawlcost.servers(crawlcost.reference("slow")) == 1125
    assert crawlcost.thin_client(64, 2.0, 32) == 4 and matching.exhaustive_cost([3, 2, 2]) == 12


def test_containers(spark, tmp_path):
    """Both readers give the records that were written, at their offsets."""
    from leanarchive.sources import containers

    containers.register(spark)
    rows = [("", 0, f"u{i}", "h", 10 * i, bytes([i, 10, 13]) * i) for i in range(40)]
    spark.createDataFrame(rows, containers.SCHEMA).repartition(3).write.format("record-containers").option("path", str(tmp_path / "c")).mode("append").save()
    ways = [spark.read.format("record-containers").option("path", str(tmp_path / "c")).load(), containers.read_containers(spark, f"file:{tmp_path}/c")]
    a, b = (sorted((r["container"], r["offset"], r["url"], r["hash"], r["start"], bytes(r["body"])) for r in w.collect()) for w in ways)
    assert a == b and sorted(x[2:] for x in a) == sorted(x[2:] for x in rows)
