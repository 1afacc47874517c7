"""The node table, and documents whose missing parts are calls.

One row a node. ``anc``: ids of the ancestors, root first; ``path``: their labels; ``tag``: the element's label, of a value
or call that of its parent, so that a column statistic tells which files hold what a pattern names.
Calls are kept apart from data, in a small table, since each round removes some and adds others.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: column, type: of every node table.
NODES = (
    "doc_id string, node_id string, parent_id string, anc array<string>, path array<string>, depth int, ord array<bigint>, kind string, "
    "label string, tag string, key string, mode string, role string, produced_by string, call_chain array<string>, round int, ext_key string"
)
COLUMNS = [c.split()[0] for c in NODES.split(", ")]


@dataclass
class View:
    """Nodes that are made of a staged table when they are read. Views of one ``kind`` are made alike, of tables with the same columns."""

    kind: tuple
    base: DataFrame
    rows: Callable[[DataFrame], DataFrame | None]


def frames(parts: list[DataFrame | View]) -> list[DataFrame]:
    """``parts`` as tables: a scan reads the tables of all views of a kind at once, so plans don't grow with the rounds."""
    kinds: dict[tuple, list[View]] = {}
    for p in parts:
        if isinstance(p, View):
            kinds.setdefault(p.kind, []).append(p)
    made = []
    for views in kinds.values():
        one = views[0]
        base = one.base if len(views) == 1 else one.base.sparkSession.read.schema(one.base.schema).parquet(*dict.fromkeys(f.rsplit("/", 1)[0] for v in views for f in v.base.inputFiles()))
        made.append(one.rows(base))
    return [*(p for p in parts if not isinstance(p, View)), *(m for m in made if m is not None)]


@dataclass
class IntensionalDocs:
    """Data nodes in append-only parts (one a round), and the calls that are still there."""

    parts: list[DataFrame | View]
    calls: DataFrame
    labels: frozenset[str] | None = None  # elements kept by projection; None: all
    round: int = 0
    trace: list[DataFrame] = field(default_factory=list)

    @property
    def data(self) -> DataFrame:
        first, *more = frames(self.parts)
        for p in more:
            first = first.unionByName(p)
        return first

    @property
    def nodes(self) -> DataFrame:
        return self.data.unionByName(self.calls)


def projected(nodes: DataFrame, labels: frozenset[str] | None) -> DataFrame:
    """Only elements that a query names, their values, and all calls."""
    return nodes if labels is None else nodes.filter((F.col("kind") == "call") | F.col("tag").isin(*labels))
