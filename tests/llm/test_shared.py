import os

import numpy as np
import pyarrow as pa

from cubefind.llm.shared import PrefixHash, SortedArrays, drop_intermediate, small_batches, stored, word_spans


def test_intermediate_tables_go_when_told(spark):
    drop_intermediate(spark)
    df = stored(spark.range(5), "t")
    path = df.inputFiles()[0].removeprefix("file:").replace("///", "/")
    assert os.path.exists(path) and df.count() == 5
    assert drop_intermediate(spark) == 1 and not os.path.exists(path)


def test_sorted_arrays_find_every_key_and_no_other(spark):
    rng = np.random.default_rng(1)
    keys = np.unique(rng.integers(-(2**63), 2**63 - 1, 500))
    df = spark.createDataFrame([(int(k), i) for i, k in enumerate(keys)], "key long, value long")
    arrays = SortedArrays.write(df, "key", "value")
    asked = np.concatenate([keys, keys + 1]).view(np.uint64)
    hit, values = arrays.find(asked)
    assert hit[:500].all() and values[:500, 0].tolist() == list(range(500))
    assert hit[500:].tolist() == np.isin(keys + 1, keys).tolist()
    none = SortedArrays.write(df.where("false"), "key")
    assert not none.find(asked)[0].any()


def test_batches_are_cut_by_bytes():
    texts = [b"x" * n for n in (10, 0, 5000, 3, 3, 900, 20_000, 1)]
    batch = pa.RecordBatch.from_arrays([pa.array(texts, pa.binary())], names=["text"]).slice(1)
    parts = [b.column("text").to_pylist() for b in small_batches([batch], "text", 1000)]
    assert [t for p in parts for t in p] == texts[1:] and all(len(p) == 1 or sum(map(len, p)) <= 1000 for p in parts)


def test_ranges_with_equal_bytes_have_equal_hashes():
    data = np.frombuffer(b"the cat and the cat" * 3, np.uint8)
    h = PrefixHash(data)
    a, b = h.of(np.array([0, 4, 8]), np.array([7, 7, 11])), h.of(np.array([12, 16, 27]), np.array([19, 19, 30]))
    assert a.tolist() == b.tolist() and len(set(a.tolist())) == 3


def test_words_do_not_cross_rows():
    data = np.frombuffer(b"ab cd" + b"" + b"ef\tg", np.uint8)
    starts, ends, rows = word_spans(data, np.array([0, 5, 5, 9]))
    assert list(zip(starts, ends, rows)) == [(0, 2, 0), (3, 5, 0), (5, 7, 2), (8, 9, 2)]
