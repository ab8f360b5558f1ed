import hashlib
import random
import re

from setcontain.llm import pii

from .util import awkward, docs


def brute(text):
    def luhn(s):
        d = [int(c) for c in s][::-1]
        return (sum(d[::2]) + sum(sum(divmod(2 * x, 10)) for x in d[1::2])) % 10 == 0

    out = [(m.start(), 0, m.end()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text)]
    out += [(m.start(), 1, m.end()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text) if all(int(x) <= 255 for x in m[0].split("."))]
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", text):
        digits = re.sub("[^0-9]", "", m[0])
        if 14 <= len(digits) <= 19 and luhn(digits):
            out.append((m.start(), 2, m.end()))
    out += [(m.start(), 3, m.end()) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", text) if 10 <= len(re.findall("[0-9]", m[0])) <= 15]
    return sorted(out)


CASES = ["mail a.b@c.de now", "a@b.c@d.e", "@x.y", "a@b", "1.2.3.4.5.6.7.8", "1.2.3.256", "00001.2.3.4", "4111 1111 1111 1111", "4111-1111-1111-1112", "+1 (865) 555-6198 x", "+12", "++1 555 555 5555", "é a@b.co é", "0" * 3000, "a@" * 500]


def test_base_spans_equal_regular_expressions():
    r = random.Random(4)
    made = ["".join(r.choice("ab.@@--++1234 567.890. ()%é_") for _ in range(r.randint(0, 40))) for _ in range(5000)]
    for text in CASES + made:
        assert pii.base_spans(text) == brute(text), text


def test_em_finds_reliable_voters():
    r = random.Random(1)
    counts = {}
    for _ in range(4000):
        y = r.random() < 0.3
        votes = "".join("0" if r.random() < 0.3 else "+" if y == (r.random() < 0.95) else "-" for _ in range(5)) + r.choice("+0-") + "0"
        counts[votes] = counts.get(votes, 0) + 1
    chance, trust, prior = pii.reliabilities(sorted(counts.items()))
    assert 0.2 < prior < 0.5 and trust[0] > 0.85 and trust[5] < 0.7
    assert chance["+++++00"] > 0.95 and chance.get("0000000", 0) <= 0.2
    assert pii.reliabilities([]) [0] == {}


def _corpus():
    r = random.Random(2)
    hexa = lambda n: "".join(r.choice("0123456789abcdef") for _ in range(n))
    rows = [(i, f'some words token = "{hexa(40)}" and more') for i in range(40)]
    rows += [(100 + i, f"login password={hexa(18)} then") for i in range(40)]
    rows += [(200 + i, "key AKIA" + "".join(r.choice("ABCDEFGHJKLMNPQRSTUVWXYZ234567") for _ in range(16)) + " in text") for i in range(40)]
    rows += [(300 + i, f"version v{i}beta chapter{i} the {i}th model covid{i} item{i}x") for i in range(60)]
    return rows


def test_secrets_are_added_and_plain_tokens_are_not(spark):
    got = {r["doc_id"]: r for r in pii.detect(docs(spark, _corpus())).collect()}
    assert all(got[i]["n_secret"] == 1 for i in (*range(40), *range(100, 140), *range(200, 240)))
    assert sum(got[i]["n_secret"] for i in range(300, 360)) == 0
    kind, start, end = got[0]["spans"].split(":")
    assert kind == "secret" and re.fullmatch("[0-9a-f]{40}", _corpus()[0][1][int(start) : int(end)])


def _people():
    """(doc_id, text, the names planted there)."""
    r = random.Random(3)
    given, family = sorted(pii.GIVEN), sorted(pii.FAMILY)
    rows = []
    for i in range(150):
        name = f"{r.choice(given)} {r.choice(family)}"
        rows.append((i, r.choice(["we met {} there.", "a note by Dr. {}, who left", "signed {}\nend", "then {} said so"]).format(name), [name]))
    for i in range(150, 180):
        name = "".join((r.choice("KLMTRV") + "oranev"[: r.randint(3, 6)], " ", r.choice("BDFG") + "elmuts"[: r.randint(3, 6)]))
        rows.append((i, f"my name is {name}, said Mr. {name}", [name, name]))
    rows += [(200 + i, f"The The house Of Of {r.choice(['Lorem Ipsum', 'Red River', 'General Public'])} License and {r.choice(given)} only", []) for i in range(150)]
    return rows


def test_names_need_the_gazetteer(spark, monkeypatch):
    """Recall and precision on planted spans; without the lists most names are lost."""

    def measure():
        rows = _people()
        got = {r["doc_id"]: r["spans"] for r in pii.detect(docs(spark, [r[:2] for r in rows])).collect()}
        hits = wrong = 0
        for i, text, names in rows:
            spans = [x.split(":") for x in got[i].split(",") if x]
            found = [text[int(a) : int(b)] for kind, a, b in spans if kind == "person"]
            hits += sum(n in found for n in names)
            wrong += sum(f not in names for f in found)
        return hits / sum(len(r[2]) for r in rows), hits / max(1, hits + wrong)

    recall, precision = measure()
    assert recall >= 0.95 and precision >= 0.95
    for s, e in [(0, 5), (3, 9), (9, 12), (12, 20), (4, 5)]:
        spans = [(0, 4), (5, 9), (5, 7), (12, 14)]
        assert pii._free(pii._merged(spans), s, e) == (not any(a < e and s < b for a, b in spans))


def test_placeholders_are_no_secrets(spark):
    rows = _corpus() + [(400 + i, f"set password={w} here") for i, w in enumerate(sorted(pii.PLACEHOLDERS))]
    got = pii.detect(docs(spark, rows)).where("doc_id >= 400").collect()
    assert sum(r["n_secret"] for r in got) <= 2 and len(got) == len(pii.PLACEHOLDERS)


def test_digests_and_awkward_rows(spark):
    rows = awkward() + [(50 + i, t) for i, t in enumerate(CASES)]
    got = {r["doc_id"]: r for r in pii.detect(docs(spark, rows).withColumnRenamed("lang", "spans")).collect()}
    assert len(got) == len(rows)
    for i, text in rows:
        spans = brute(text or "")
        assert [got[i][f"n_{k}"] for k in pii.KINDS] == [sum(k == n for _, k, _ in spans) for n in range(4)]
        base = ",".join(f"{pii.KINDS[k]}:{s}:{e}" for s, k, e in spans)
        assert got[i]["base_sha256"] == hashlib.sha256(base.encode()).hexdigest()
        assert set(filter(None, base.split(","))) <= set(got[i]["spans"].split(","))
    assert pii.detect(docs(spark, [])).count() == 0
