"""Page markup: inline resources, URL rewriting and injection, with a tolerant parser."""

from __future__ import annotations

from collections.abc import Iterator
from html.parser import HTMLParser

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from leanarchive.functions import jsparse

URL_ATTRIBUTES = {"href", "src", "action", "poster", "data"}


class _Resources(HTMLParser):
    """Inline scripts and styles, linked URLs, and event handlers of a page, also a truncated one."""

    def __init__(self) -> None:
        super().__init__(convert_charrefs=True)
        self.found: list[tuple[str, str, str]] = []
        self.inside, self.text = "", ""

    def handle_starttag(self, tag, attrs):
        for name, value in attrs:
            if name in URL_ATTRIBUTES and value:
                self.found.append(("link", tag, value))
            elif name.startswith("on") and value:
                self.found.append(("handler", tag, value))
            elif value:
                self.found.append(("attribute", tag, f"{name}={value}"))
        if tag in ("script", "style"):
            self.inside, self.text = tag, ""

    def handle_data(self, data):
        if self.inside:
            self.text += data

    def handle_endtag(self, tag):
        if tag == self.inside:
            self.found.append((self.inside, tag, self.text))
            self.inside = ""

    def close(self):
        before, rest = self.text, self.rawdata  # what an unclosed script still holds; some parser versions drop it
        super().close()
        if self.inside:
            self.text = self.text if len(self.text) > len(before) else before + rest
            self.found.append((self.inside, self.inside, self.text))
            self.inside = ""


def resources_of(html: str) -> Iterator[tuple[str, str, str]]:
    """(kind, tag, value): script, style, link, handler or attribute."""
    parser = _Resources()
    parser.feed(html or "")
    parser.close()
    yield from parser.found


def resources(pages: DataFrame) -> DataFrame:
    """(page_id, nth, kind, tag, value) of pages (page_id, html)."""

    def run(batches):
        for batch in batches:
            rows = [(i, n, *r) for i, html in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True) for n, r in enumerate(resources_of(html))]
            cols = list(zip(*rows, strict=True)) if rows else [[]] * 5
            types = [pa.int64(), pa.int32(), pa.string(), pa.string(), pa.string()]
            yield pa.RecordBatch.from_arrays([pa.array(c, type=t) for c, t in zip(cols, types, strict=True)], names=["page_id", "nth", "kind", "tag", "value"])

    return pages.select("page_id", "html").mapInArrow(run, "page_id long, nth int, kind string, tag string, value string")


def script_facts(scripts: DataFrame) -> DataFrame:
    """(page_id, nth, functions, calls, closures, aliases, bytes, parsed) of scripts (page_id, nth, src); bytes: of the outermost functions."""
    names = ["page_id", "nth", "functions", "calls", "closures", "aliases", "bytes", "parsed"]

    def run(batches):
        for batch in batches:
            rows = []
            for i, nth, src in zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True):
                src = src or ""
                fns = jsparse.functions(src)
                closures = {f for f, _, kind in jsparse.scopes(src) if kind == "closure"}
                inside = sum(b - a for (_, a, b), f in zip(jsparse.byte_ranges(src), fns or [], strict=False) if f.parent < 0)
                rows.append((i, nth, len(fns or []), len(jsparse.calls(src)), len(closures), len(jsparse.aliases(src)), inside, fns is not None))
            cols = list(zip(*rows, strict=True)) if rows else [[]] * len(names)
            types = [pa.int64(), pa.int32(), *[pa.int64()] * 5, pa.bool_()]
            yield pa.RecordBatch.from_arrays([pa.array(c, type=t) for c, t in zip(cols, types, strict=True)], names=names)

    return scripts.select("page_id", F.col("nth").cast("int").alias("nth"), "src").mapInArrow(run, "page_id long, nth int, functions long, calls long, closures long, aliases long, bytes long, parsed boolean")


def alias_assignments(scripts: DataFrame) -> DataFrame:
    """(page, alias, target) of plain assignments between names in scripts (page, src)."""

    def run(batches):
        for batch in batches:
            rows = [(i, a, t) for i, src in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True) for a, t in jsparse.aliases(src or "")]
            cols = list(zip(*rows, strict=True)) if rows else [[]] * 3
            yield pa.RecordBatch.from_arrays([pa.array(c, type=t) for c, t in zip(cols, (pa.int64(), pa.string(), pa.string()), strict=True)], names=["page", "alias", "target"])

    return scripts.select("page", "src").mapInArrow(run, "page long, alias string, target string")


def closure_readers(scripts: DataFrame) -> DataFrame:
    """(page, function) of named functions in scripts (page, src) that use a variable of an enclosing function."""

    def run(batches):
        for batch in batches:
            rows = []
            for i, src in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                fns = jsparse.functions(src or "") or []
                rows += [(i, fns[f].name) for f in sorted({f for f, _, kind in jsparse.scopes(src or "") if kind == "closure" and f >= 0})]
            cols = list(zip(*rows, strict=True)) if rows else [[]] * 2
            yield pa.RecordBatch.from_arrays([pa.array(c, type=t) for c, t in zip(cols, (pa.int64(), pa.string()), strict=True)], names=["page", "function"])

    return scripts.select("page", "src").mapInArrow(run, "page long, function string")


def rewrite_urls(html: Column, prefix: str, ts: str) -> Column:
    """Statically embedded URLs pointing to the archive's copy of that time: absolute and site-rooted href and src values."""
    return F.regexp_replace(html, r'(href|src)="(https?://|/)', f'$1="{prefix}/{ts}/$2')


def inject_head(html: Column, script: str) -> Column:
    """html with a script as the first thing in its head; pages without a head get it in front."""
    tag = f"<script>{script}</script>"
    return F.when(html.rlike("(?i)<head[^>]*>"), F.regexp_replace(html, "(?i)^(.*?<head[^>]*>)", "$1" + tag.replace("\\", "\\\\").replace("$", "\\$"))).otherwise(F.concat(F.lit(tag), html))
