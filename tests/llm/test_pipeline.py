"""The pipeline against its stages done plainly, and the registered queries against SQL."""

import corpus_pipeline
import duckdb
from pyspark.sql import functions as F
from evenload.llm import decontam, linededup, packing, queries, toxicity

from .test_linededup import plain as plain_lines
from .test_packing import best_fit
from .test_simhash import plain_components, plain_print


def test_stages_keep_the_columns(spark, sf001):
    docs = spark.read.parquet(f"{sf001}/documents.parquet")
    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "line_dedup", "near_dedup", "decontamination", "packing"]
    for _, stage in corpus_pipeline.STAGES[:-1]:
        assert stage(spark, docs, sf001).dtypes == docs.dtypes


def test_stages_with_odd_rows_and_clashing_names(spark, sf001):
    """Nulls, empty texts, repeated rows, a very long text, an empty table, and columns named as the operators name theirs."""
    line = "one line that stands in many documents"
    rows = [(1, None), (2, ""), (3, "a plain text"), (3, "a plain text"), (None, "no id here"), (4, "word " * 200_000), *((10 + k, f"{line}\nown {k}") for k in range(10))]
    clash = {c: F.lit("x") for c in ("toxicity", "n_lines", "n_removed", "drop", "fresh", "rest", "hit_spans", "n_words", "id", "fp", "component", "row", "n")}
    docs = spark.createDataFrame(rows, "doc_id long, text string").withColumns({"lang": F.lit("en"), "source": F.concat(F.lit("s"), F.col("doc_id").cast("string")), "n_chars": F.length("text").cast("long")} | clash)
    ids = lambda df: sorted((r.doc_id is None, r.doc_id or 0) for r in df.collect())
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, sf001)
        assert out.columns == docs.columns and out.where(" and ".join(f"`{c}` = 'x'" for c in clash)).count() == out.count()
        if name == "near_dedup":  # one of the null and the empty text stays, and one of the two equal rows
            assert ids(out.where("doc_id < 10 or doc_id is null")) == [(False, 1), (False, 3), (False, 4), (True, 0)]
        else:
            assert ids(out) == ids(docs)
        if name == "line_dedup":
            assert out.where(F.col("text").contains(line)).count() == 1 and out.where("n_chars <> length(text)").count() == 0
        assert stage(spark, docs.where("false"), sf001).count() == 0
    packed = corpus_pipeline.STAGES[-1][1](spark, docs, sf001)
    assert {r.doc_id for r in packed.collect()} == {i for i, _ in rows} and packed.where("doc_id < 3 and length = 1").count() == 2
    assert corpus_pipeline.STAGES[-1][1](spark, docs.where("false"), sf001).count() == 0


def test_run_against_plain_stages(spark, sf01):
    docs = spark.read.parquet(f"{sf01}/documents.parquet")
    model = toxicity.fit(docs, spark.read.parquet(f"{sf01}/labels.parquet"))
    match = toxicity.Matcher(model)
    *w, constant = model.weights
    toxic = lambda t: sum(a * b for a, b in zip(w, toxicity.features((t or "").encode(), match), strict=True)) + constant >= -0.8472978603872034  # noqa: E731  logit of 0.3
    rows = sorted((r.doc_id, r.text, r.source) for r in docs.collect() if not toxic(r.text))
    assert 0 < len(rows) < docs.count()
    source = {i: s for i, _, s in rows}
    rows = [(i, t, source[i]) for i, t, _ in plain_lines(rows, linededup.MIN_SITES)]
    component = plain_components({i: plain_print(t) for i, t, _ in rows})
    rows = [r for r in rows if component[r[0]] == r[0]]
    index = decontam.Index([(r.item_id, (r.text or "").encode()) for r in spark.read.parquet(f"{sf01}/benchmark.parquet").collect()])
    tokens, pieces, seen = packing.WordTokens(queries.tokenizer_path()), {}, decontam.WordHashes()
    for i, text, _ in rows:
        words = decontam.word_list((text or "").encode())
        mask, _ = index.find(words, decontam.hashed(words, seen))
        n = len(tokens.encode([decontam._without((text or "").encode(), decontam._spans(mask))])[0]) // 4 + 1
        for k in range(-(-n // packing.SIZE)):
            pieces[i, k] = min(packing.SIZE, n - k * packing.SIZE)
    out = corpus_pipeline.run(spark, sf01).collect()
    assert {(r.doc_id, r.piece): r.length for r in out} == pieces
    assert len({r.sequence_id for r in out}) == len(best_fit(pieces.values(), packing.SIZE))


def test_queries_with_sql(spark, sf01):
    con = duckdb.connect()
    for name in ("documents", "benchmark"):
        con.execute(f"CREATE VIEW {name} AS SELECT * FROM '{sf01}/{name}.parquet'")
    for name, sql in queries.oracle_sql().items():
        df = queries.queries()[name](spark, sf01)
        rel = con.execute(sql)
        names = [d[0] for d in rel.description]
        assert sorted(map(tuple, df.select(names).collect())) == sorted(rel.fetchall())


def test_every_operator_has_its_query():
    names = list(queries.queries())
    assert [n.split("_")[0] for n in names] == [f"op{k}" for k in range(1, 11)] + ["pipeline"]
