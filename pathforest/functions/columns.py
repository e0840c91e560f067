"""Column expressions without Python in the task."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql.types import DataType


def _col(c: Column | str) -> Column:
    return F.col(c) if isinstance(c, str) else c


def tokenise_tags(body: Column | str) -> Column:
    """Tags of a text in order, end tags with a leading slash; comments and declarations are none."""
    clean = F.regexp_replace(_col(body), r"(?s)<!--.*?-->|<![^>]*>|<\?.*?\?>", "")
    return F.regexp_extract_all(clean, F.lit(r"<(/?[A-Za-z][\w:.\-]*)[^>]*>"), F.lit(1))


def decode_entities(text: Column | str) -> Column:
    """The five entities of XML; the ampersand last, so nothing is decoded twice."""
    out = _col(text)
    for name, char in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&apos;", "'"), ("&amp;", "&")):
        out = F.replace(out, F.lit(name), F.lit(char))
    return out


def canon(column: Column | str, kind: str | DataType) -> Column:
    """One text for each value: money with two places, days of times, else the plain cast."""
    from pathforest.trees.families import canonical

    return canonical(_col(column), kind if isinstance(kind, str) else kind.simpleString())


def path_has(path: Column | str, labels: list[str]) -> Column:
    """Whether an array of labels holds ``labels`` in this order, with any gaps: a descendant path, folded."""
    wanted = F.array(*[F.lit(x) for x in labels])
    reached = F.aggregate(_col(path), F.lit(0), lambda n, x: F.when(x == F.get(wanted, n), n + 1).otherwise(n))
    return reached == len(labels)


def path_suffix(path: Column | str, k: int) -> Column:
    """The last ``k`` labels, or all of a shorter path."""
    p = _col(path)
    return F.slice(p, F.greatest(F.size(p) - k, F.lit(0)) + 1, F.lit(k))


def attrs_map(tag: Column | str) -> Column:
    """Quoted attributes of a start tag's text as a map; of repeated names the first counts."""
    names = F.regexp_extract_all(_col(tag), F.lit(r"""([\w:.\-]+)\s*=\s*(?:"[^"]*"|'[^']*')"""), F.lit(1))
    values = F.regexp_extract_all(_col(tag), F.lit(r"""[\w:.\-]+\s*=\s*("[^"]*"|'[^']*')"""), F.lit(1))
    pairs = F.arrays_zip(names.alias("k"), F.transform(values, lambda v: F.substr(v, F.lit(2), F.length(v) - 2)).alias("v"))
    first = F.aggregate(
        pairs,
        F.array().cast("array<struct<k:string,v:string>>"),
        lambda acc, p: F.when(F.exists(acc, lambda q: q["k"] == p["k"]), acc).otherwise(F.concat(acc, F.array(F.struct(p["k"].alias("k"), p["v"].alias("v"))))),
    )
    return F.map_from_entries(first)


def json_nodes(text: Column | str) -> Column:
    """Members of a JSON object as an array of ``(key, value)``, ordered by key; null for other texts."""
    return F.array_sort(F.map_entries(F.from_json(_col(text), "map<string,string>")))


def heap_parent(i: Column | str, levels: int = 1) -> Column:
    """Ancestor of a heap-numbered node, ``levels`` above."""
    return F.shiftright(_col(i), levels)


def span(l: Column | str = "l", r: Column | str = "r") -> Column:  # noqa: E741
    """Numbers that a node's interval takes."""
    return _col(r) - _col(l) + 1


def xpath_count(xml: Column | str, path: str) -> Column:
    """How many nodes a unary path selects, by the built-in engine; bodies must be well-formed."""
    return F.xpath_int(_col(xml), F.lit(f"count({path})"))
