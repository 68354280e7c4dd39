import hashlib

from sketchsim.llm import chat


def test_round_trip_of_hostile_texts(spark):
    texts = ["", None, "</turn>\n", "### x: ", "\\b\\h\\l", "a\\", "#", "</turn>", "x\n### user\ny</turn>\n", "<<\\\\##", "\n\n"]
    rows = [(1, i, role, t) for i, t in enumerate(texts) for role in ("user", "assistant", "a\nb</turn>\n# \\n", None)]
    rows += [(2, 5, "assistant", "late"), (2, 1, "user", "early"), (2, 1, "user", "early"), (None, 0, "user", "x")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    out = chat.format_conversations(df)
    got = {r.conv_id: r for r in out.collect()}
    key = lambda r: (r[1], r[2] or "", r[3] or "")
    for c in (1, 2, None):
        source = sorted((r for r in rows if r[0] == c), key=key)
        assert got[c].identical and [(t.role, t.text) for t in got[c].turns] == [(r[2] or "", r[3] or "") for r in source]
    d = {r.conv_id: r for r in chat.digests(out).collect()}
    said = "".join(r[3] or "" for r in sorted((r for r in rows if r[0] == 1), key=key) if r[2] == "assistant")
    assert d[1].loss_chars == len(said) and d[1].loss_sha256 == hashlib.sha256(said.encode()).hexdigest()
    assert chat.format_conversations(df.where("conv_id = 99")).count() == 0


def test_no_python_in_the_plan(spark):
    df = spark.createDataFrame([(1, 0, "user", "x")], "conv_id long, turn long, role string, text string")
    plan = chat.digests(chat.format_conversations(df))._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan


def test_pipeline_against_stages_in_plain_python(spark, sf_dir):
    import corpus_pipeline as p
    from sketchsim.llm import decontaminate, gbdt, pieces, pseudonyms, simhash

    out = {r.doc_id: r for r in p.run(spark, sf_dir).collect()}
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    trees = gbdt.fit_quality(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    rows = sorted((r.doc_id, r.text) for r in docs.collect())
    import numpy as np

    rows = [r for r, s in zip(rows, trees.score(np.array([gbdt.statistics(t) for _, t in rows])), strict=True) if s >= 0.7]
    sets = {d: set(simhash.shingle_hashes(t).tolist()) for d, t in rows}
    up = {d: d for d, _ in rows}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    ids = sorted(sets)
    for a in ids:
        for b in ids:
            if a < b:
                both = len(sets[a] & sets[b])
                if both >= 0.8 * (len(sets[a]) + len(sets[b]) - both) and (r := sorted((root(a), root(b))))[0] != r[1]:
                    up[r[1]] = r[0]
    rows = [r for r in rows if root(r[0]) == r[0]]
    leaks = decontaminate.Leaks([(r.item_id, r.text) for r in spark.read.parquet(f"{sf_dir}/benchmark.parquet").collect()])
    rows = [(d, pseudonyms.pseudonymise(t, pseudonyms.session_key(spark))[0]) for d, t in rows if not leaks.find(t)]
    model = pieces.PieceModel(open(pieces.default_model(), "rb").read())
    assert {d: (t, model.encode(t)) for d, t in rows} == {d: (r.text, r.ids) for d, r in out.items()}
    assert all(r.decoded_same for r in out.values())


def test_stages_with_odd_and_empty_tables(spark, sf_dir):
    """Null and repeated ids, null and empty texts, extra columns of clashing names."""
    import corpus_pipeline as p

    schema = "doc_id long, text string, lang string, source string, n_chars long, score double, ids string, h long, extra map<string,int>"
    rows = [(1, None, "en", "s", 0, 1.0, "x", 1, {"a": 1}), (None, "null id", "en", None, 7, 1.0, "x", 1, None), (2, "", "en", "s", 0, None, "y", 2, {}), (2, "", "en", "s", 0, None, "y", 2, {}), (5, "word " * 30000, "en", "s", 1, 2.0, None, 3, None)]
    docs = spark.createDataFrame(rows, schema)
    for name, stage in p.STAGES:
        for table in (docs, docs.where("false")):
            out = stage(spark, table, sf_dir)
            got = out.collect()
            assert out.columns[: len(docs.columns)] == docs.columns or name == "pieces"
            assert len(got) <= table.count() and (name != "near_dedup" or sorted(r.doc_id or -1 for r in got) == ([-1, 1, 5] if table is docs else []))


def test_registered_queries_run(spark, sf_dir):
    """Each query's columns, over its whole table."""
    import __spark_entry__

    first = {
        "op2": ["doc_id", "text"], "op3": ["page_id", "host", "path", "rule", "verdict"], "op4": ["doc_id", "item_id"], "op5": ["vec_id", "n_links", "component_id", "kept"],
        "op6": ["doc_id", "expected_severity", "grade"], "op7": ["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans"],
        "op8": ["doc_id", "held_out", "score", "predicted"], "op10": ["doc_id", "ids", "n_tokens", "decoded_same"],
    }
    tables = {"op3": "pages", "op5": "embeddings"}
    for name, run in __spark_entry__.queries().items():
        op = name.partition("_")[0]
        if op in first:
            out = run(spark, sf_dir)
            assert out.columns[: len(first[op])] == first[op]
            count = spark.read.parquet(f"{sf_dir}/{tables.get(op, 'documents')}.parquet").count()
            assert out.count() == count or op == "op4"
