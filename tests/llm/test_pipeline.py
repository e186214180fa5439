"""The pipeline's stages: columns, order, and what each leaves out."""

import corpus_pipeline as P


def test_stages(spark, data):
    docs = spark.read.parquet(f"{data}/documents.parquet")
    assert [n for n, _ in P.STAGES] == ["quality_classifier", "exact_dedup", "near_dedup", "source_mix", "bpe"]
    columns, sizes = docs.columns, [docs.count()]
    for name, step in P.STAGES[:-1]:
        docs = P.stage(step(spark, docs, data), name)
        assert docs.columns == columns
        sizes.append(docs.count())
    assert sizes[0] >= sizes[1] > sizes[2] >= sizes[3] > 0 and sizes[4] > 0
    last = P.STAGES[-1][1](spark, docs, data)
    assert last.count() == sizes[4] and "n_tokens" in last.columns


def test_entry_registers_the_pipeline():
    import __spark_entry__ as e

    names = e.queries()
    assert "pipeline" in names and all(any(n.startswith(f"op{i}_") for n in names) for i in range(1, 11))


ODD = "doc_id long, text string, lang string, source string, n_chars long, rows long, uses long, weight string, __d string"


def odd_documents(spark):
    """Null ids, texts and sources, empty and repeated rows, one long text, and columns with the operators' own names."""
    plain = "the quick brown fox jumps over the lazy dog while many other words go by in this long enough text about nothing "
    rows = [(i, plain + f"number {i} " * 3 + " ".join(f"w{i}x{k}" for k in range(40)), "en", f"s{i % 3}", 1, 1, 1, "w", "d") for i in range(40)]
    rows += [(None, plain * 2, "en", None, None, 1, 1, None, None), (None, None, None, None, None, None, None, None, None), (50, "", "en", "s1", 0, 1, 1, "w", "d"), (51, " \n", "en", "s1", 2, 1, 1, "w", "d")]
    rows += [rows[3], rows[3], (60, "long " * 40000, "en", "s2", 1, 1, 1, "w", "d"), (61, "y" * 100000, "en", "s2", 1, 1, 1, "w", "d")]
    return spark.createDataFrame(rows, ODD)


def test_stages_take_odd_rows(spark, data):
    docs = odd_documents(spark)
    for name, step in P.STAGES[:-1]:
        before = {tuple(r) for r in docs.collect()}
        docs = P.stage(step(spark, docs, data), name)
        kept = docs.collect()
        assert docs.schema.names == ODD.replace(" long", "").replace(" string", "").split(", ") and kept and {tuple(r) for r in kept} <= before, name
        if name == "exact_dedup":
            ids = [r.doc_id for r in kept]
            assert ids.count(3) <= 1 and sum(not (r.text or "").strip() for r in kept) <= 1
    last = P.STAGES[-1][1](spark, docs, data).collect()
    assert len(last) == docs.count() and all(r.n_tokens == len(r.ids) for r in last)


def test_stages_take_an_empty_table(spark, data):
    docs = odd_documents(spark).limit(0)
    for name, step in P.STAGES[:-1]:
        docs = P.stage(step(spark, docs, data), name)
        assert docs.count() == 0
    assert P.STAGES[-1][1](spark, docs, data).count() == 0


def test_the_run_is_its_stages(spark, data):
    """run() gives the rows of the stages, one after the other, and near copies and junk go while clean documents stay."""
    docs = spark.read.parquet(f"{data}/documents.parquet")
    for _, step in P.STAGES:
        docs = P.stage(step(spark, docs, data), "again")
    key = lambda r: (r.doc_id, r.n_tokens, tuple(r.ids), r.decoded)
    assert sorted(map(key, P.run(spark, data).collect())) == sorted(map(key, docs.collect()))
