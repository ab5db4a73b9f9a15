"""Small hand-written trees with known values."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

_SCHEMA = "entity long, dewey array<long>, path string, value string"


def _rows(label: str, fields: list[str], entities: list[tuple]) -> list[tuple]:
    return [(e, [0, e, n], f"db/{label}/{f}", v) for e, row in enumerate(entities, 1) for n, (f, v) in enumerate(zip(fields, row, strict=True), 1)]


FIXTURES: dict[str, list[tuple]] = {
    "tiny_bib": _rows("paper", ["booktitle", "title"], [("VLDB", "XML Integration"), ("SIGMOD", "XML Design")]),
    "tiny_movie": _rows("movie", ["plot", "tagline", "writer"], [("robot boy", "truth hides", "Aldiss"), ("robot war", "nothing waits", "Stone"), ("evolution island", "run now", "Fagan"), ("evolution lab", "fear ends", "Fagan")]),
    "tiny_near": _rows("proceedings", ["editor", "title"], [("dan", "EDBT 2009"), ("eve", "EDBT 2010")]) + [(e + 10, [0, e + 10, *d[2:]], p, v) for e, d, p, v in _rows("paper", ["author", "title"], [("dan", "XML views"), ("eve", "graph joins")])],
    "tiny_authors": [(1, [0, 1, 100, 1], "db/paper/author/name", "A"), (1, [0, 1, 101, 1], "db/paper/author/name", "B"), (2, [0, 2, 1], "db/proceedings/title", "EDBT")],
    "tiny_repeat": [(1, [0, 1, 100, 100], "db/paper/author/name", "a1"), (1, [0, 1, 100, 101], "db/paper/author/name", "a2"), (1, [0, 1, 101, 100], "db/paper/author/name", "b"), (1, [0, 1, 102, 100], "db/paper/author/name", "c")],
    "tiny_kind": _rows("order", ["code", "pay", "note"], [(f"code{i}", ("cash", "check", "credit card")[i % 3], f"word{i % 7} common thing{i}") for i in range(60)]),
}


def fixture(spark: SparkSession, name: str) -> DataFrame:
    return spark.createDataFrame(FIXTURES[name], _SCHEMA)
