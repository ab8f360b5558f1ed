import hashlib

import pytest
from pyspark.sql import functions as F

from setcontain.llm import line_dedup as ld

from .util import LOW, awkward, docs, prose

SPACES = " \t\n\r\x0b\x0c"


def brute(rows, min_chars=40, min_docs=5):
    holders = {}
    for i, text in rows:
        for line in (text or "").split("\n"):
            holders.setdefault(line.strip(SPACES).translate(LOW), set()).add(i)
    rank = lambda i: -1 if i is None else i
    shared = {k: max(v, key=rank) for k, v in holders.items() if len(k) >= min_chars and len(v) >= min_docs}
    out = []
    for i, text in rows:
        lines = (text or "").split("\n")
        kept = [x for x in lines if shared.get(k := x.strip(SPACES).translate(LOW), i) == i or k not in shared]
        out.append((i, len(lines), len(lines) - len(kept), hashlib.sha256("\n".join(kept).encode()).hexdigest()))
    return sorted(out, key=str)


def _rows():
    common, other, short = prose(70, 12), prose(71, 15), "too short to matter"
    assert len(common) >= 40
    rows = [(100 + i, f"{common}\nown {i}\n {common.upper()}\t\n{short}") for i in range(7)]
    rows += [(200 + i, f"{other}\n{prose(i, 30)}") for i in range(4)]
    rows += [(300 + i, "\n".join([prose(400 + j, 20) for j in range(80)] + [common])) for i in range(6)]
    return rows + awkward()


def _shown(decisions):
    return sorted((tuple(r) for r in decisions.select("doc.doc_id", "ld_lines", "ld_n_dropped", F.sha2("ld_kept_text", 256)).collect()), key=str)


@pytest.mark.parametrize("hot", [False, True])
def test_equals_brute_force(spark, monkeypatch, hot):
    """With and without digests that are common enough to be added up first."""
    if hot:
        monkeypatch.setattr(ld, "HOT_LEAST", 3)
        monkeypatch.setattr(ld, "HOT_SHARE", 10**9)
    got = ld.line_decisions(docs(spark, _rows()))
    assert _shown(got) == brute(_rows())
    rows = got.collect()
    assert any(r["ld_keep_bitmap"] for r in rows) and all((r["ld_keep_bitmap"] is None) == (r["ld_n_dropped"] == 0) for r in rows)
    wide = next(r for r in rows if r["doc"]["doc_id"] == 300)
    bits = {64 * w + k for w, word in wide["ld_keep_bitmap"].items() for k in range(64) if word >> k & 1}
    assert sorted(wide["ld_keep_bitmap"]) == [0, 1] and bits == set(range(81, 128)) and wide["ld_n_dropped"] == 81


def test_blanks_are_the_six_only(spark):
    """Line ends of other alphabets stay part of the key, blanks before them too; long runs of blanks are quick."""
    body = prose(70, 12)
    ends = [" \x85", "\x85", " \u2028", "\u2029 ", "\xa0", "\u3000", "\x1c"]
    rows = [(10 * k + i, body + e) for k, e in enumerate(ends) for i in range(3 + k)]
    rows += [(500 + i, " " * 300_000 + body.upper() + "\r" + "\t" * 300_000) for i in range(6)] + [(600, body + " " * 500_000 + body)]
    assert _shown(ld.line_decisions(docs(spark, rows))) == brute(rows)


def test_repeated_rows_count_once(spark):
    line = prose(70, 12)
    rows = [(1, line)] * 9 + [(2, line), (3, line), (4, line)]
    assert all(r["ld_n_dropped"] == 0 for r in ld.line_decisions(docs(spark, rows)).collect())
    got = ld.line_decisions(docs(spark, rows + [(5, line)])).collect()
    assert sum(r["ld_n_dropped"] for r in got) == 12


def test_clashing_columns_stay(spark):
    names = ["ld_lines", "ld_key", "ld_doc", "bm_keep", "bm_dropped", "doc", "rank", "line", "c_key"]
    df = docs(spark, _rows()).selectExpr("*", *(f"'{n}' AS {n}" for n in names))
    got = ld.dedup_lines(df)
    assert got.schema.simpleString() == df.schema.simpleString()
    assert all(r[n] == n for r in got.collect() for n in names)
    assert _shown(ld.line_decisions(df)) == brute(_rows())


def test_decisions_come_from_the_sorted_runs(spark):
    """One exchange by range with its sort feeds the ranks; none follows before the decisions."""
    plan = ld.dropped_lines(docs(spark, _rows()))._jdf.queryExecution().sparkPlan().toString()
    assert "Window" in plan
    whole = ld.dropped_lines(docs(spark, _rows()))
    whole.collect()
    text = whole._jdf.queryExecution().executedPlan().toString().split("Initial Plan")[0]
    ranked = text[text.index("Window") :]
    assert "Sort [ld_key" in ranked and "rangepartitioning(ld_key" in ranked
    assert "hashpartitioning" not in ranked[: ranked.index("rangepartitioning")]


def test_documents_keep_their_columns(spark):
    df = docs(spark, _rows())
    got = ld.dedup_lines(df)
    assert got.schema.simpleString() == df.schema.simpleString() and got.count() == len(_rows())
    assert all(r["n_chars"] == len(r["text"] or "") for r in got.collect())
    assert ld.dedup_lines(docs(spark, [])).count() == 0


def test_no_python_in_the_plan(spark):
    plan = ld.line_decisions(docs(spark, _rows()))._jdf.queryExecution().executedPlan().toString()
    assert not any(x in plan for x in ("Python", "Arrow", "Pandas"))
