import random

import numpy as np
import pyarrow as pa

from natrep.llm import _exchange as ex
from natrep.llm import _text as tx

BLANK = b" \t\n\x0b\x0c\r"


def words_of(text: bytes) -> list[bytes]:
    return text.translate(bytes(32 if b in BLANK else b for b in range(256))).split()


def test_words_and_hashes():
    rng = random.Random(1)
    texts = ["".join(rng.choice("ab \t\nÉß") for _ in range(rng.randint(0, 30))) for _ in range(200)] + ["", "a", " "]
    seen = {}
    for _, n, data, off in tx.slices(pa.array([*texts, None]), limit=100):
        w = tx.Words(data, off)
        raw = data.tobytes()
        for k in range(n):
            mine = [raw[w.starts[i] : w.ends[i]] for i in range(w.first[k], w.first[k + 1])]
            assert mine == words_of(raw[off[k] : off[k + 1]])
            for i, word in zip(range(w.first[k], w.first[k + 1]), mine, strict=True):
                assert seen.setdefault(word, w.hash[i]) == w.hash[i]
    assert len(set(seen.values())) == len(seen)


def test_slices_cover_all_rows():
    column = pa.array(["abc", None, "", "x" * 50, "yz"])
    got = [(row, n, data.tobytes()) for row, n, data, _ in tx.slices(column.slice(1), limit=10)]
    assert [g[:2] for g in got] == [(0, 2), (2, 1), (3, 1)] and b"".join(g[2] for g in got) == b"x" * 50 + b"yz"


def test_grams_stay_in_their_document():
    data, off = np.frombuffer(b"a b c d e", np.uint8), np.array([0, 5, 9])
    w = tx.Words(data, off)
    assert tx.gram_starts(w, 2).tolist() == [0, 1, 3]
    assert tx.gram_starts(w, 9).tolist() == []


def test_packed_numbers_return():
    h = np.array([1, 2**63 + 5, 2**40 - 1, 0], np.uint64)
    assert tx.unpack40(tx.pack40(h)).tolist() == [int(x) % 2**40 for x in h]
    for width in (4, 5, 6, 8):
        assert ex.unplanes(ex.planes(h & tx.U64(2 ** min(31, 8 * width) - 1), width), width).tolist() == [int(x) % 2 ** min(31, 8 * width) for x in h]
    assert ex.unplanes(ex.planes(np.array([-3, 4]).view(np.uint64), 8), 8).tolist() == [-3, 4]


def test_nothing_packs_to_nothing():
    for width in (4, 6, 8):
        assert ex.unplanes(ex.planes(np.zeros(0, np.int64), width), width).tolist() == []


def test_runs_of_equal_numbers():
    assert list(ex.runs_of(np.array([4, 4, 9, 4]))) == [(4, 0, 2), (9, 2, 3), (4, 3, 4)]
    assert list(ex.runs_of(np.zeros(0, np.int64))) == []


def test_marks_return_to_their_documents():
    ids, marks = np.array([7, -2, 7, 9]), np.array([1, 2, 3, 4], "<i4")
    back = ex.send_back(ids, marks, 3)
    for bucket in set(back.column("bucket").to_pylist()):
        m = ex.Marks(back.filter(pa.compute.equal(back.column("bucket"), bucket)), "<i4")
        for d in m.ids.tolist():
            assert sorted(m.of(d).tolist()) == sorted(marks[ids == d].tolist())
    assert ex.Marks(back.slice(0, 0), "<i4").of(7).tolist() == []


def test_buckets_agree(spark):
    df = spark.createDataFrame([(x,) for x in (0, 1, -5, 2**62, 12345678901)], "doc_id bigint")
    got = {r[0]: r[1] for r in df.select("doc_id", ex.bucket("doc_id", 37)).collect()}
    assert all(ex.bucket_of(np.array([k]), 37)[0] == v for k, v in got.items())
