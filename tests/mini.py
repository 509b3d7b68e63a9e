"""A graph of nine entities whose counts are worked out by hand."""

from __future__ import annotations

from graphsel.graph.build import Graph

CLASSES = [(f"b{k}", "Book") for k in (1, 2, 3, 4)] + [(f"a{k}", "Author") for k in (1, 2, 3)] + [("a1", "Novelist"), ("a2", "Novelist"), ("c1", "City"), ("c2", "City")]
RELATIONS = [("b1", "written_by", "a1"), ("b2", "written_by", "a1"), ("b3", "written_by", "a2"), ("b4", "written_by", "a3"), ("b4", "written_by", "a1"), ("a1", "born_in", "c1"), ("a2", "born_in", "c1"), ("a3", "born_in", "c2")]
TITLES = {"b1": "red river", "b2": "red night", "b3": "blue river", "b4": "night train"}
NAMES = {"a1": "mara stone", "a2": "ivo stone", "a3": "mara reed", "c1": "stone harbour", "c2": "reedville"}
YEARS = {"b1": "1990", "b2": "1990", "b3": "2001"}


def mini_graph(spark) -> Graph:
    attrs = [(s, "title", v, "text") for s, v in TITLES.items()] + [(s, "name", v, "text") for s, v in NAMES.items()] + [(s, "year", v, "exact") for s, v in YEARS.items()]
    return Graph(spark.createDataFrame(CLASSES, "s string, c string"), spark.createDataFrame(RELATIONS, "s string, r string, t string"), spark.createDataFrame(attrs, "s string, a string, v string, kind string"))
