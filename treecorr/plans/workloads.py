"""Planted keyword queries with relevance by predicate: 25 on short fields, 40 on long ones."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treecorr.operators import search

_P, _O, _C, _D, _T = "db/part/", "db/order/", "db/customer/", "db/doc/", "db/conversation/turn/"
#: query: (tree, ((keyword, path that is meant), ...)).  Fixed values.
PLANTED: dict[str, tuple[str, tuple[tuple[str, str], ...]]] = {}
for _n, (_a, _b) in enumerate((("promo", "bolt"), ("economy", "widget"), ("standard", "gear"), ("medium", "plate"), ("small", "ring"), ("large", "rod"), ("promo", "gizmo"), ("economy", "bolt")), 1):
    PLANTED[f"SHORT-{_n:02}"] = ("part", ((_a, _P + "type"), (_b, _P + "name")))
for _n, (_a, _b) in enumerate((("small", "widget"), ("hot", "plate"), ("red", "bolt"), ("blue", "gear")), 9):
    PLANTED[f"SHORT-{_n:02}"] = ("part", ((_a, _P + "name"), (_b, _P + "name")))
for _n, (_a, _b) in enumerate((("urgent", "machinery"), ("high", "building"), ("medium", "automobile"), ("low", "household"), ("specified", "furniture")), 13):
    PLANTED[f"SHORT-{_n:02}"] = ("order", ((_a, _O + "priority"), (_b, _O + "customer/segment")))
for _n, (_a, _b) in enumerate((("africa", "building"), ("america", "machinery"), ("asia", "household"), ("europe", "furniture")), 18):
    PLANTED[f"SHORT-{_n:02}"] = ("customer", ((_a, _C + "nation/region/name"), (_b, _C + "segment")))
for _n, (_a, _b) in enumerate((("bolt", "urgent"), ("widget", "low"), ("gear", "high"), ("plate", "medium")), 22):
    PLANTED[f"SHORT-{_n:02}"] = ("order", ((_a, _O + "line/part/name"), (_b, _O + "priority")))
for _n, (_a, _b) in enumerate(
    (("de", "keit"), ("de", "ersch"), ("de", "heit"), ("de", "sten"), ("en", "esat"), ("en", "ndat"), ("en", "ndon"), ("en", "ndtion"), ("es", "mente"), ("es", "ciónas"), ("es", "ciónue"), ("es", "queque"), ("fr", "éeux"), ("fr", "éque"), ("fr", "èaux"), ("fr", "oution")), 1
):
    PLANTED[f"LONG-{_n:02}"] = ("doc_flat", ((_a, _D + "lang"), (_b, _D + "body")))
for _n in range(6):
    PLANTED[f"LONG-{17 + _n}"] = ("doc_flat", ((f"src{_n}", _D + "source"), (("esat", "estion")[_n % 2], _D + "body")))
for _n, (_a, _b) in enumerate((("anea", "attion"), ("esndha", "reedes"), ("edouhe", "erreth"), ("erndou", "innd"), ("the", "therhean"), ("ater", "thble")), 23):
    PLANTED[f"LONG-{_n}"] = ("doc_flat", ((_a, _D + "title"), (_b, _D + "title")))
for _n, _w in enumerate((("tisher", "heention", "inenan"), ("shanin", "hahahe", "inonble"), ("lyndre", "threeain", "ndorea"), ("anonhath", "thtieding", "haedea"), ("cióncies", "ciónrrñco", "ñraez"), ("inginan", "rebleer", "anwhhe")), 29):
    PLANTED[f"LONG-{_n}"] = ("doc_flat", tuple((w, _D + "body") for w in _w))
for _n, (_a, _b) in enumerate((("nicht", "enach"), ("thing", "blely"), ("ering", "heble"), ("thble", "hable")), 35):
    PLANTED[f"LONG-{_n}"] = ("conv", ((_a, _T + "user"), (_b, _T + "assistant")))
for _n, (_a, _b) in enumerate((("êeux", "que"), ("the", "and")), 39):
    PLANTED[f"LONG-{_n}"] = ("page", ((_a, "db/page/html/body/article/h1/#text"), (_b, "db/page/html/body/article/p/#text")))


def trees_of(which: str) -> tuple[str, ...]:
    """The trees that the planted queries whose name starts with ``which`` ask."""
    return tuple(dict.fromkeys(t for q, (t, _) in PLANTED.items() if q.startswith(which)))


def planted(spark: SparkSession, tree: str, which: str = "") -> DataFrame:
    """query_id, pos, term, meant: the planted queries of a tree whose name starts with ``which``."""
    rows = [(q, n, w, p) for q, (t, words) in PLANTED.items() if t == tree and q.startswith(which) for n, (w, p) in enumerate(words)]
    return spark.createDataFrame(rows, "query_id string, pos int, term string, meant string")


def relevant_answers(hits: DataFrame, queries: DataFrame) -> DataFrame:
    """query_id, answer_key: answers whose keywords all lie in the fields that are meant."""
    meant = hits.join(F.broadcast(queries.select("query_id", "pos", "meant")), ["query_id", "pos"]).filter("path = meant").drop("meant")
    return search.candidates(meant, queries).select("query_id", "answer_key").distinct()


def planted_sql(tree: str, which: str = "") -> str:
    rows = ", ".join(f"('{q}', {n}, '{w}', '{p}')" for q, (t, words) in PLANTED.items() if t == tree and q.startswith(which) for n, (w, p) in enumerate(words))
    return f"(SELECT * FROM (VALUES {rows}) v(query_id, pos, term, meant))"
