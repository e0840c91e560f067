"""Linear path queries: steps joined by ``/`` (child) or ``//`` (descendant), tags or quoted values."""

from __future__ import annotations

import re
from collections.abc import Iterable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

CHILD, DESCENDANT = "/", "//"
ELEMENT, VALUE = "e", "v"

_STEP = re.compile(r"""(//|/)\s*(?:"([^"]*)"|'([^']*)'|([\w@:.\-]+))""")
_TAIL = re.compile(r"""\[\s*(\.?(?://|/)[^\[\]=]+?)\s*=\s*("[^"]*"|'[^']*')\s*\]$""")


class UnsupportedPath(ValueError):
    """The text is no linear path of child and descendant steps."""


@dataclass(frozen=True)
class Step:
    axis: str
    kind: str
    label: str

    def __str__(self) -> str:
        return self.axis + (f'"{self.label}"' if self.kind == VALUE else self.label)


@dataclass(frozen=True)
class PathQuery:
    query_id: str
    steps: tuple[Step, ...]

    def __str__(self) -> str:
        return "".join(map(str, self.steps))


def parse_path(text: str, query_id: str | None = None) -> PathQuery:
    """``//book//title/"XML"``; a last predicate such as ``//book[.//title='XML']`` becomes further steps."""
    rest = text.strip()
    if tail := _TAIL.search(rest):
        rest = rest[: tail.start()] + tail[1].removeprefix(".") + "/" + tail[2]
    if re.search(r"::|\*|\[|\]|\(|\)|\||@(?![\w])|\.\.", re.sub(r"""("[^"]*"|'[^']*')""", "", rest)):
        raise UnsupportedPath(f"only child and descendant steps over tags and values: {text!r}")
    steps, at = [], 0
    while at < len(rest):
        found = _STEP.match(rest, at)
        if not found:
            raise UnsupportedPath(f"no step at {rest[at:]!r} in {text!r}")
        axis, double, single, tag = found.groups()
        value = double if double is not None else single
        if steps and steps[-1].kind == VALUE:
            raise UnsupportedPath(f"a value ends a path: {text!r}")
        steps.append(Step(axis, ELEMENT if value is None else VALUE, tag if value is None else value))
        at = found.end()
    if not steps:
        raise UnsupportedPath("an empty path")
    return PathQuery(query_id or text.strip(), tuple(steps))


def parse_paths(paths: dict[str, str] | Iterable[str]) -> list[PathQuery]:
    named = paths.items() if isinstance(paths, dict) else ((p, p) for p in paths)
    return [parse_path(text, name) for name, text in named]


QUERY_SCHEMA = "query_id string, steps array<struct<axis:string,kind:string,label:string>>"


def queries_to_df(spark: SparkSession, queries: Iterable[PathQuery]) -> DataFrame:
    return spark.createDataFrame([(q.query_id, [(s.axis, s.kind, s.label) for s in q.steps]) for q in queries], QUERY_SCHEMA)


def queries_from_df(df: DataFrame) -> list[PathQuery]:
    """Query objects of a query table. The query set is shipped to every task, so it is collected by design."""
    return [PathQuery(r.query_id, tuple(Step(s.axis, s.kind, s.label) for s in r.steps)) for r in df.collect()]
