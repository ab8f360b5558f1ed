import hashlib
import random

import numpy as np
import pytest

from setcontain.llm import suffix_dedup as s

from .util import awkward, docs, prose


def test_suffix_order_equals_sorting():
    r = random.Random(3)
    for n in [*range(12), 30, 31, 32, 100, 200]:
        for letters in (1, 2, 3, 200):
            codes = np.array([r.randrange(letters) for _ in range(n)], np.uint8)
            assert s.suffix_order(codes).tolist() == sorted(range(n), key=lambda i: codes[i:].tolist())


def test_equal_windows_get_equal_numbers():
    data = np.frombuffer((b"abcdefghij" * 30 + bytes(range(100)) + b"abcdefghij" * 12), np.uint8)
    starts = np.arange(len(data) - 99)
    number = s.equal_windows(data, starts)
    names = {}
    for i, k in zip(starts.tolist(), number.tolist(), strict=True):
        assert names.setdefault(k, data[i : i + 100].tobytes()) == data[i : i + 100].tobytes()
    assert len(names) == len({data[i : i + 100].tobytes() for i in starts})


def test_every_window_has_one_anchor():
    texts = [prose(i, 120).encode() for i in range(4)] + [b"", b"x" * 99, b"y" * 500]
    seen = {i: [] for i in range(len(texts))}
    for text, _, _, lo, span, ahead in s.anchors(texts):
        for t, a, n, p in zip(text.tolist(), lo.tolist(), span.tolist(), ahead.tolist(), strict=True):
            seen[t] += range(a, a + n + 1)
            assert 0 <= p <= 76 and n <= p
    for i, text in enumerate(texts):
        assert sorted(seen[i]) == list(range(max(0, len(text) - 99)))


def brute(rows, width=100):
    seen, out = {}, {}
    for i, text in sorted((r for r in rows if r[0] is not None), key=lambda r: r[0]):
        b = (text or "").encode()
        gone = np.zeros(len(b) + 1, np.int64)
        for k in range(len(b) - width + 1):
            first = seen.setdefault(b[k : k + width], (i, k))
            if first != (i, k):
                gone[k] += 1
                gone[k + width] -= 1
        cut = np.cumsum(gone)[: len(b)] > 0
        rest = bytes(np.frombuffer(b, np.uint8)[~cut]) if len(b) else b""
        out[i] = (len(b), int(cut.sum()), int((np.diff(np.r_[0, cut.astype(int)]) == 1).sum()), hashlib.sha256(rest).hexdigest())
    return out


def _got(df):
    return {r["doc_id"]: (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in df.collect() if r["doc_id"] is not None}


@pytest.mark.parametrize("hot", [4000, 1])
def test_removals_equal_brute_force(spark, monkeypatch, hot):
    monkeypatch.setattr(s, "HOT_KEY", hot)
    passage, line = prose(900, 40), prose(901, 9)
    r = random.Random(6)
    rows = [(1000 + i, prose(i, r.randint(5, 80)) + ("\n" + passage if i % 3 == 0 else "") + ("\n" + line if i % 2 else "")) for i in range(40)]
    rows += [(500, rows[0][1]), (501, rows[0][1][:150] + "CHANGED" + rows[0][1][150:]), (502, "ab" * 300), (503, "ab" * 100 + passage), (504, "z" * 400), (505, passage + passage)]
    rows += awkward()
    assert _got(s.remove_repeats(docs(spark, rows).withColumnRenamed("lang", "kept"))) == brute(rows)


def test_empty_table_and_null_ids(spark):
    assert s.remove_repeats(docs(spark, [])).count() == 0
    text = prose(7, 60)
    got = s.remove_repeats(docs(spark, [(None, text), (1, text), (1, text), (2, text)])).collect()
    assert sorted((str(r["doc_id"]), r["n_removed"] > 0) for r in got) == [("1", False), ("1", False), ("2", True), ("None", False)]
