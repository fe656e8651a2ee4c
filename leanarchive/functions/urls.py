"""URL decomposition and party test as column expressions."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SCHEME = r"^([A-Za-z][A-Za-z0-9+.\-]*)://"
#: Public suffixes of more than one label that this engine knows; others count as one label.
LONG_SUFFIXES = ("co.uk", "ac.uk", "gov.uk", "com.au", "co.jp", "com.br", "co.in", "github.io")


def _or_null(x: Column) -> Column:
    return F.when(x != "", x)


def stripped(url: Column) -> Column:
    """The URL without fragment and query."""
    return F.regexp_replace(url, r"[?#].*$", "")


def host_of(url: Column) -> Column:
    return _or_null(F.lower(F.regexp_extract(url, SCHEME[:-3] + r"://(?:[^/?#@]*@)?([^/?#:@]+)", 2)))


def decompose(df: DataFrame, col: str = "url") -> DataFrame:
    """df with scheme, host, port, path, basename, query, fragment, stripped.

    The fragment goes before the query is looked for; hosts are lower-cased. A
    null URL gives nulls; a malformed one a null host and the text before the
    first "?" or "#" as stripped.
    """
    url = F.col(col)
    plain = F.regexp_replace(url, r"#.*$", "")
    path = F.regexp_replace(stripped(url), r"^[A-Za-z][A-Za-z0-9+.\-]*://[^/]*", "")
    return df.withColumns(
        {
            "scheme": _or_null(F.lower(F.regexp_extract(url, SCHEME, 1))),
            "host": host_of(url),
            "port": F.regexp_extract(url, SCHEME[:-3] + r"://[^/?#]*:([0-9]+)(?:[/?#]|$)", 2).try_cast("int"),
            "path": path,
            "basename": F.regexp_extract(path, r"([^/]*)$", 1),
            "query": _or_null(F.regexp_extract(plain, r"\?(.*)$", 1)),
            "fragment": _or_null(F.regexp_extract(url, r"#(.*)$", 1)),
            "stripped": stripped(url),
        }
    )


def registrable(host: Column, suffixes: Sequence[str] = LONG_SUFFIXES) -> Column:
    """The domain a host's owner registered: one label more than its public suffix."""
    labels = F.split(F.lower(host), r"\.")
    n = F.size(labels)
    last = F.concat_ws(".", F.slice(labels, F.greatest(n - 1, F.lit(1)), 2))
    longer = F.concat_ws(".", F.slice(labels, F.greatest(n - 2, F.lit(1)), 3))
    return F.when(host.isNotNull(), F.when(last.isin(*suffixes), longer).otherwise(last))


def is_third_party(host: Column, page_host: Column, suffixes: Sequence[str] = LONG_SUFFIXES) -> Column:
    """Whether the registrable domains differ; unknown hosts count as first party."""
    return F.coalesce(registrable(host, suffixes) != registrable(page_host, suffixes), F.lit(False))


def host_suffixes(host: Column) -> Column:
    """The host and each of its parent domains."""
    labels = F.split(host, r"\.")
    return F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.concat_ws(".", F.slice(labels, i, F.size(labels))))
