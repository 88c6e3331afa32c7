from collections import defaultdict

from pyspark.sql import functions as F

from evenload.llm import linededup


def plain(rows, least):
    sites, first = defaultdict(set), {}
    order = lambda i: (i is None, i or 0)
    for i, text, site in rows:
        for line in (text or "").split("\n"):
            if line := line.strip(" \t\r"):
                sites[line] |= {site} - {None}
                first[line] = min(first.get(line, i), i, key=order)
    wide = {k for k, v in sites.items() if len(v) >= least}
    for i, text, _ in rows:
        if text is None:
            yield i, None, 0
        else:
            lines = text.split("\n")
            kept = [x for x in lines if (y := x.strip(" \t\r")) not in wide or first[y] == i]
            yield i, "\n".join(kept), len(lines) - len(kept)


def check(spark, rows, least):
    df = spark.createDataFrame(rows, "doc_id long, text string, source string").withColumns({c: F.lit("clash") for c in ("n_removed", "drop", "gone_id", "fresh")})
    got = [(r.doc_id, r.text, r.n_removed) for r in linededup.remove_boilerplate(df, min_sites=least).collect()]
    key = lambda r: (r[0] is None, r[0] or 0, r[1] or "")
    assert sorted(got, key=key) == sorted(plain(rows, least), key=key)


def test_around_the_threshold(spark):
    rows, n = [], 0
    for sites in range(1, 30):
        for s in range(sites):
            n += 1
            rows.append((n, f"line {sites}\n own {n} \n\n\tline {sites} ", f"s{s}"))
    for least in (2, 8, 12):
        check(spark, rows, least)


def test_edges(spark):
    rows = [(1, None, "a"), (2, "", "a"), (3, "x\n\nx", "a"), (3, "x\n\nx", "a"), (4, "x", "b"), (None, "x\ny", "c"), (5, "x\r\nz", None), (6, "long line " * 100_000 + "\nx", "d")]
    check(spark, rows, 3)
    df = spark.createDataFrame(rows, "doc_id long, text string, source string")
    assert linededup.remove_boilerplate(df.where("false")).count() == 0


def test_main_path_is_native(spark, sf01):
    plan = linededup.remove_boilerplate(spark.read.parquet(f"{sf01}/documents.parquet"))._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan
