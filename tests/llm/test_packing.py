import zlib
from collections import defaultdict

from cubefind import _tokenizer_assets
from tokenizers import Tokenizer

from cubefind.llm.packing import cut, pack, pack_ids
from tests.llm.fixtures import frame, texts

PATH = _tokenizer_assets.path("word_bpe_49k.json")


def test_cut_covers_every_length():
    for n in (1, 2, 3, 100, 682, 683, 1024, 2047, 2048, 2049, 5000):
        assert sum(cut(n, 2048)) == n and max(cut(n, 2048)) <= 2048


def check(df, rows, ids):
    packed = pack(df, PATH)
    got = packed.assignment.collect()
    tokenizer = Tokenizer.from_file(PATH)
    want = sorted((str(i), zlib.crc32(pack_ids(tokenizer.encode(t or "", add_special_tokens=False).ids + [1]))) for i, t in zip(ids, rows))
    full = {}
    for r in packed.pieces.collect():
        full.setdefault((r.row_id, r.doc_id), []).append((r.start, r.ids))
    assert sorted((str(k[1]), zlib.crc32(b"".join(x for _, x in sorted(v)))) for k, v in full.items()) == want
    bins = defaultdict(list)
    by_doc = defaultdict(list)
    for r in got:
        bins[r.sequence_id].append((r.offset, r.length))
        by_doc[r.row_id].append((r.start, r.length, r.doc_tokens))
    for b in bins.values():
        at = 0
        for offset, length in sorted(b):
            assert offset == at
            at += length
        assert at <= 2048
    for parts in by_doc.values():
        at = 0
        for start, length, total in sorted(parts):
            assert start == at
            at += length
        assert at == total
    tokens = sum(r.length for r in got)
    assert len(bins) <= tokens // 2048 + 3
    return packed


def test_pieces_and_bins(spark):
    rows = texts()
    packed = check(frame(spark, rows, extra=True), rows, list(range(len(rows))))
    seqs = packed.sequences().collect()
    assert {len(r.ids) for r in seqs} == {2048}


def test_nulls_repeats_and_empty(spark):
    rows = ["same words here", "same words here", None, "x"]
    check(frame(spark, rows, ids=[1, 1, None, 2]), rows, [1, 1, None, 2])
    assert pack(frame(spark, []), PATH).assignment.count() == 0
