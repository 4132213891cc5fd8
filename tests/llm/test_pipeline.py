"""Each stage against a plain version on its own input."""

import os

import pytest

SF = "/root/testdata/sf0.001"
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="no test tables")


def test_stages(spark):
    import corpus_pipeline as p
    from cubefind.llm.shared import stored
    from tests.llm.test_decontaminate import brute as leaks
    from tests.llm.test_line_chunks import brute as lines
    from tests.llm.test_simhash import kept_by_brute

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    assert [n for n, _ in p.STAGES] == ["toxicity", "line dedup", "simhash near-dedup", "benchmark decontamination", "packing"]
    labels = {r.doc_id: r.toxic for r in spark.read.parquet(f"{SF}/labels.parquet").collect()}
    clean = stored(p.drop_toxic(spark, docs, SF), "t")
    assert clean.columns == docs.columns
    left = {r.doc_id: r.text for r in clean.collect()}
    all_docs = {r.doc_id: r.text for r in docs.collect()}
    assert all(left[i] == all_docs[i] for i in left)
    right = sum((i in left) == (y == 0) for i, y in labels.items() if i in all_docs)
    assert right >= 0.95 * sum(i in all_docs for i in labels)

    def pairs(df):
        return [(r.doc_id, r.text) for r in df.collect()]

    before = sorted(pairs(clean))
    short = stored(p.drop_repeated_lines(spark, clean, SF), "t")
    assert short.columns == docs.columns
    assert sorted(pairs(short)) == sorted(zip([i for i, _ in before], lines([t for _, t in before], [i for i, _ in before])))
    assert all(r.n_chars == len(r.text) for r in short.collect() if r.text != left[r.doc_id])
    before = sorted(pairs(short))
    one = stored(p.drop_near_duplicates(spark, short, SF), "t")
    want = kept_by_brute([t for _, t in before], [i for i, _ in before])
    assert sorted(str(i) for i, _ in pairs(one)) == want
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    before = sorted(pairs(one))
    rest = stored(p.drop_contaminated(spark, one, SF), "t")
    assert {i for i, _ in pairs(rest)} == {i for (i, _), b in zip(before, leaks([t for _, t in before], items)) if not b[1]}
    packed = p.pack_sequences(spark, rest, SF).collect()
    assert {r.doc_id for r in packed} == {i for i, _ in pairs(rest)}
    assert p.run(spark, SF).count() == len(packed)


def test_any_columns_and_awkward_rows(spark, tmp_path):
    """Columns named like those that stages add, nulls, repeated rows, and empty tables."""
    import corpus_pipeline as p
    from pyspark.sql import functions as F
    from tests.llm.fixtures import frame, texts

    rows = [*texts(n=12), None, "twice the same text", "twice the same text"]
    ids = [None if i == 3 else i for i in range(len(rows) - 1)] + [len(rows) - 2]
    docs = frame(spark, rows, ids, extra=True)
    for name in ("toxic_score", "sentences", "lines_seen", "lines_removed", "text_kept", "toxic", "label", "hashes", "given_0", "c0", "given_1", "stay", "class", "fp0", "words", "n_hit"):
        docs = docs.withColumn(name, F.lit(name))
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    for name in ("labels", "benchmark"):
        spark.read.parquet(f"{SF}/{name}.parquet").write.parquet(f"{tmp_path}/{name}.parquet")
    kept = spark.read.parquet(f"{tmp_path}/documents.parquet")
    for _, stage in p.STAGES[:-1]:
        kept = stage(spark, kept, str(tmp_path))
        assert kept.columns == docs.columns
        assert all(r.lines_seen == "lines_seen" and r.fp0 == "fp0" for r in kept.collect())
    assert p.run(spark, str(tmp_path)).count() >= kept.count() > 0
    docs.where("false").coalesce(1).write.parquet(f"{tmp_path}/none/documents.parquet")
    for name in ("labels", "benchmark"):
        spark.read.parquet(f"{SF}/{name}.parquet").where("false").coalesce(1).write.parquet(f"{tmp_path}/none/{name}.parquet")
    assert p.run(spark, f"{tmp_path}/none").count() == 0
