"""Personal data by weak supervision.

Base spans follow fixed patterns and checks and always stay.  For data without such patterns (secrets, local telephone numbers, names of persons)
candidate spans are voted on by regex, gazetteer and context labelers (+ for, - against, 0 abstains).  Gazetteers hold given names, family names and function words, which vote, and placeholders that stand
where a secret would, which are no candidates.  Votes are counted over all documents by
pattern; expectation-maximisation over the patterns estimates each labeler's reliability and the probability of every
pattern.  These probabilities train a logistic span classifier over votes and shapes, which decides.

Only pattern counts reach the driver: at most `PATTERNS` distinct (votes, shape) rows of each kind, the most frequent first,
a bounded sample for the classifier; counts for the reliabilities use the (kind, votes) patterns, of which there are at most kinds x 3^7.

Defined results: null text is empty; empty text has no spans; null doc_id is kept; repeated rows get equal results; empty table, no rows;
other columns are ignored.
"""

from __future__ import annotations

import bisect
import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import batch, slices, staged, table

KINDS = ("email", "ip", "card", "phone")
ADDED = ("secret", "local_phone", "person")
PATTERNS = 20_000
VOTERS = 7

# The forms of the base kinds.  Possessive where no shorter match could follow.
_AT = re.compile(r"@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_IP = re.compile(r"(?<![0-9])([0-9]++)\.([0-9]++)\.([0-9]++)\.([0-9]++)")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])++")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
# Key formats, and words beside secrets and telephone numbers.
_KNOWN_KEY = re.compile(r"(?:AKIA|ASIA)[0-9A-Z]{16}|gh[pousr]_[A-Za-z0-9]{30,}|sk-[A-Za-z0-9-]{20,}|xox[abp]-[A-Za-z0-9-]{10,}|eyJ[A-Za-z0-9_-]{20,}|AIza[A-Za-z0-9_-]{30,}")
_KEY_STARTS = ("AKIA", "ASIA", "ghp_", "gho_", "ghu_", "ghs_", "ghr_", "sk-", "xox", "eyJ", "AIza")
_SECRET_WORDS = re.compile(r"(?i)(?:pass(?:word|wd|phrase)?|pwd|token|secret|api[_-]?key|access[_-]?key|auth|bearer|credential|private[_-]?key)\W{0,6}$")
_PHONE_WORDS = re.compile(r"(?i)(?:tel(?:ephone|efon|éfono|éphone)?|phone|call|mobile|cell|fax)\W{0,4}$")
_HEX = re.compile(r"[0-9a-f]{16,}|[0-9A-F]{16,}")
_TAME = re.compile(r"(?i)v?[0-9]+(?:st|nd|rd|th|px|km|kg|mb|gb|s|m)?|[a-z]{1,12}[0-9]{1,4}[a-z]?|[0-9]{1,4}[a-z]{1,12}|[0-9:.,/-]+")
_RUN = re.compile(r"[A-Za-z0-9_+/-]+")
_DIGITS = re.compile(r"[0-9]+")
_ASSIGN = re.compile(r"[=:]")
_VALUE = re.compile(r"[\"' ]{0,3}([A-Za-z0-9_+/-]{6,})")
_LOCAL_PHONE = re.compile(r"(?<![0-9+])(?:\([0-9]{3}\) ?|[0-9]{3}[ .-])[0-9]{3}[ .-][0-9]{4}(?![0-9])")


_TITLES = re.compile(r"(?i)(?:\b(?:mr|mrs|ms|dr|prof|herr|frau|señor|señora|don|doña|monsieur|madame|mme|mlle)\.?|\b(?:name is|named|called|signed|sincerely|regards|contact|author|heiße|me llamo|je m'appelle)[:,]?)\s+$")
_NAME = re.compile(r"(?<![\w.@/-])[A-ZÀ-ÖØ-Þ][a-zß-öø-ÿ]+ [A-ZÀ-ÖØ-Þ][a-zß-öø-ÿ]+(?![\w@/])")
# Gazetteers.  Frequent given and family names of four languages, function words, and placeholders of secrets.
GIVEN = frozenset("""
    James John Robert Michael William David Richard Joseph Thomas Charles Christopher Daniel Matthew Anthony Steven Paul Andrew George Kevin Brian Edward Ronald
    Mary Patricia Jennifer Linda Elizabeth Barbara Susan Jessica Sarah Karen Nancy Lisa Margaret Sandra Ashley Emily Donna Michelle Carol Amanda Laura Rebecca Helen Anna
    Hans Peter Klaus Wolfgang Jürgen Dieter Uwe Stefan Andreas Sabine Ursula Monika Petra Renate Heike Katharina Johanna Jan Lukas
    José Juan Antonio Carlos Luis Miguel Jesús Javier Pedro Manuel Francisco María Carmen Ana Isabel Dolores Pilar Teresa Rosa Lucía
    Jean Pierre Michel André Philippe Alain Jacques Bernard François Louis Marie Nathalie Isabelle Sylvie Catherine Françoise Monique Camille
""".split())
FAMILY = frozenset("""
    Smith Johnson Williams Brown Jones Miller Davis Wilson Anderson Taylor Moore Jackson Martin Lee Thompson White Harris Clark Lewis Robinson Walker Young Allen King Wright Scott Hill Green Adams Baker Nelson Carter Mitchell
    Müller Schmidt Schneider Fischer Weber Meyer Wagner Becker Schulz Hoffmann Schäfer Koch Bauer Richter Klein Wolf Schröder Neumann Schwarz Zimmermann
    García Fernández González Rodríguez López Martínez Sánchez Pérez Gómez Jiménez Ruiz Hernández Díaz Moreno Álvarez Muñoz Romero Alonso Gutiérrez Navarro
    Bernard Dubois Durand Moreau Laurent Simon Lefebvre Leroy Roux Fournier Girard Bonnet Dupont Lambert Rousseau
""".split())
FUNCTION_WORDS = frozenset("The Of And In To For Is As By With From That This These Are Was Our Your Not On At It Be New Der Die Das Und Ein Eine Den Dem El La Los Las Un Una De Del Que Le Les Une Des Et Que Dans".split())
PLACEHOLDERS = frozenset("password passwd changeme example secret token none null true false test demo default value string undefined required hidden redacted placeholder yourtoken yourpassword yourkey abcdef123456 password123 letmein12 admin123".split())


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = int(c) * (1 + i % 2)
        total += d - 9 * (d > 9)
    return total % 10 == 0


def emails(text: str) -> Iterator[tuple[int, int]]:
    """From each @ outwards: the local part is the whole run before it, from where the last match ended."""
    end = at = 0
    while (at := text.find("@", at)) >= 0:
        start = at
        while start > end and text[start - 1] in _LOCAL:
            start -= 1
        m = _AT.match(text, at) if start < at else None
        if m:
            yield start, m.end()
            end = at = m.end()
        else:
            at += 1


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind number, end) in order."""
    out = [(s, 0, e) for s, e in emails(text)] if "@" in text else []
    if _DIGITS.search(text):
        out += [(m.start(), 1, m.end()) for m in _IP.finditer(text) if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in m.groups())]
        for m in _CARD.finditer(text):
            digits = m[0].replace(" ", "").replace("-", "")
            if 14 <= len(digits) <= 19 and luhn(digits):
                out.append((m.start(), 2, m.end()))
        if "+" in text:
            out += [(m.start(), 3, m.end()) for m in _PHONE.finditer(text) if 10 <= sum(c.isdigit() for c in m[0]) <= 15]
    return sorted(out)


def _merged(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """The spans in order, those that touch or overlap as one."""
    out: list[tuple[int, int]] = []
    for s, e in sorted(spans):
        if out and s <= out[-1][1]:
            out[-1] = (out[-1][0], max(e, out[-1][1]))
        else:
            out.append((s, e))
    return out


def _free(spans: list[tuple[int, int]], start: int, end: int) -> bool:
    """No span of the merged ``spans`` overlaps: of those that begin before the end only the last can reach over the start."""
    at = bisect.bisect_left(spans, (end, -1))
    return not at or spans[at - 1][1] <= start


def _shape(text: str, start: int, end: int) -> str:
    """Discrete features of a span, for the classifier."""
    value = text[start:end]
    digits, upper = sum(c.isdigit() for c in value), sum(c.isupper() for c in value)
    changes = sum(a.isdigit() != b.isdigit() for a, b in zip(value, value[1:]))
    side = lambda c: "s" if c.isspace() else "q" if c in "\"'" else "=" if c in "=:" else "w" if c.isalnum() else "." if c in ".,;!?" else "e" if not c else "o"
    return f"n{min(len(value).bit_length(), 7)} d{4 * digits // len(value)} u{4 * upper // len(value)} c{min(changes, 3)} b{side(text[start - 1 : start])} a{side(text[end : end + 1])}"


def candidates(text: str, taken: list[tuple[int, int]]) -> list[tuple[str, int, int, str, str]]:
    """(kind, start, end, votes, shape) of spans that no base span touches."""
    found: dict[tuple[int, int], str] = {}
    taken = _merged(taken)
    if _DIGITS.search(text):
        for m in _LOCAL_PHONE.finditer(text):
            if _free(taken, m.start(), m.end()):
                found[m.span()] = "local_phone"
        at = 0
        for m in _DIGITS.finditer(text):
            if m.start() < at:
                continue
            start = m.start()
            while start > at and _RUN.match(text[start - 1]):
                start -= 1
            at = _RUN.match(text, start).end()
            value = text[start:at]
            if at - start >= 8 and not value.isdigit() and re.search("[A-Za-z]", value) and _free(taken, start, at):
                found[start, at] = "secret"
    if any(p in text for p in _KEY_STARTS):
        found.update((m.span(), "secret") for m in _KNOWN_KEY.finditer(text) if _free(taken, *m.span()))
    for m in _ASSIGN.finditer(text):
        if (v := _VALUE.match(text, m.end())) and _SECRET_WORDS.search(text[max(0, m.start() - 24) : m.end()]) and _free(taken, *v.span(1)):
            found[v.span(1)] = "secret"
    found = {span: kind for span, kind in found.items() if text[slice(*span)].lower().strip("_-") not in PLACEHOLDERS}
    for m in _NAME.finditer(text):
        first, last = m[0].split(" ")
        if (first in GIVEN or last in FAMILY or _TITLES.search(text[max(0, m.start() - 24) : m.start()])) and _free(taken, *m.span()):
            found[m.span()] = "person"
    out = []
    for (s, e), kind in sorted(found.items()):
        value, before = text[s:e], text[max(0, s - 28) : s]
        near = text[max(0, s - 1) : s] + text[e : e + 1]
        if kind == "secret":
            mixed = sum(a.isdigit() != b.isdigit() for a, b in zip(value, value[1:]))
            votes = (
                "+" if _KNOWN_KEY.fullmatch(value) else "0",
                "+" if _HEX.fullmatch(value) else "0",
                "+" if mixed >= 3 and e - s >= 12 else "-" if e - s < 10 else "0",
                "+" if _SECRET_WORDS.search(before) else "0",
                "-" if _TAME.fullmatch(value) else "0",
                "+" if re.search(r"[=:][\"' ]{0,3}$", before) else "0",
                "-" if re.search(r"[/@.]", near.strip(". ")) or "//" in before[-12:] else "0",
            )
        elif kind == "person":
            first, last = value.split(" ")
            votes = (
                "+" if first in GIVEN else "0",
                "+" if last in FAMILY else "0",
                "+" if _TITLES.search(before) else "0",
                "-" if first in FUNCTION_WORDS or last in FUNCTION_WORDS else "0",
                "-" if first == last else "0",
                "-" if re.match(r" [A-ZÀ-ÖØ-Þ]", text[e : e + 2]) and text[e + 2 : e + 3] not in (".", "") else "0",
                "+" if re.match(r"(?:'s\b|,| (?:said|wrote|was|is|has|and|sagte|schrieb|dijo|escribió|a dit)\b)", text[e : e + 12]) else "0",
            )
        else:
            votes = (
                "+" if value[0] == "(" else "0",
                "+" if len(set(re.findall(r"[ .-]", value))) == 1 else "0",
                "-" if value.lstrip("(")[0] in "01" else "+",
                "+" if _PHONE_WORDS.search(before) else "0",
                "0",
                "+" if re.search(r"(?:^|[\s:])$", before) else "-",
                "-" if any(c.isalnum() for c in near) else "0",
            )
        out.append((kind, s, e, "".join(votes), _shape(text, s, e)))
    return out


def found_spans(docs: DataFrame) -> DataFrame:
    """doc_id, n_email ..., base (spans as text), candidates for every row."""
    cand = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int32()), ("end", pa.int32()), ("votes", pa.string()), ("shape", pa.string())]))
    schema = pa.schema([("doc_id", pa.int64())] + [(f"n_{k}", pa.int64()) for k in KINDS] + [("base", pa.string()), ("candidates", cand)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            counts, base, extra = [], [], []
            for text in b.column(1).to_pylist():
                text = text or ""
                spans = base_spans(text)
                counts.append([sum(k == i for _, k, _ in spans) for i in range(4)])
                base.append(",".join(f"{KINDS[k]}:{s}:{e}" for s, k, e in spans))
                extra.append([dict(zip(("kind", "start", "end", "votes", "shape"), c, strict=True)) for c in candidates(text, [(s, e) for s, _, e in spans])])
            yield batch(schema, b.column(0).cast(pa.int64()), *([c[i] for c in counts] for i in range(4)), base, extra)

    spec = "doc_id long, " + ", ".join(f"n_{k} long" for k in KINDS) + ", base string, candidates array<struct<kind:string,start:int,end:int,votes:string,shape:string>>"
    return docs.select("doc_id", "text").mapInArrow(run, spec)


def reliabilities(patterns: list[tuple[str, int]], rounds: int = 60) -> tuple[dict[str, float], np.ndarray, float]:
    """EM over (votes, count): the probability of each pattern, each labeler's reliability, the prior.

    Reliability is the chance that a vote, where one is cast, is right; abstaining says nothing.  The start is the majority of the
    votes; counts get a small prior, and no labeler is taken for worse than a coin.  Without a vote for it a span is unlikely.
    """
    if not patterns:
        return {}, np.zeros(VOTERS), 0.5
    v = np.array([["-0+".index(c) - 1 for c in votes] for votes, _ in patterns])
    n = np.array([c for _, c in patterns], float)
    p = 1 / (1 + np.exp(-2.0 * v.sum(1)))
    for _ in range(rounds):
        prior = min(0.9, max(0.1, (1 + (n * p).sum()) / (2 + n.sum())))
        right = np.where(v > 0, p[:, None], 1 - p[:, None]) * (v != 0) * n[:, None]
        cast = (v != 0) * n[:, None]
        trust = np.clip((right.sum(0) + 8) / (cast.sum(0) + 10), 0.5, 0.99)
        logit = np.log(prior) - np.log1p(-prior) + (v * (np.log(trust) - np.log1p(-trust))).sum(1)
        p = 1 / (1 + np.exp(-logit))
        p = np.where((v > 0).any(1), p, np.minimum(p, 0.2))
    return dict(zip((votes for votes, _ in patterns), p.tolist(), strict=True)), trust, float(prior)


def _features(votes: str, shape: str) -> list[str]:
    return [f"v{i}{c}" for i, c in enumerate(votes)] + shape.split()


class SpanClassifier:
    """Logistic regression on discrete features, fitted to probabilities with weights."""

    def __init__(self, rows: list[tuple[str, str, float, float]], steps: int = 400, decay: float = 1e-3):
        self.index = {f: i for i, f in enumerate(sorted({f for votes, shape, _, _ in rows for f in _features(votes, shape)}))}
        x = np.array([self._vector(votes, shape) for votes, shape, _, _ in rows])
        y, w = np.array([r[2] for r in rows]), np.sqrt(np.array([r[3] for r in rows], float))
        w /= w.sum()
        self.weights = np.zeros(x.shape[1])
        for _ in range(steps):
            p = 1 / (1 + np.exp(-x @ self.weights))
            self.weights -= 2.0 * (x.T @ (w * (p - y)) + decay * self.weights)

    def _vector(self, votes: str, shape: str) -> np.ndarray:
        out = np.zeros(len(self.index) + 1)
        out[-1] = 1
        for f in _features(votes, shape):
            if f in self.index:
                out[self.index[f]] = 1
        return out

    def probability(self, votes: str, shape: str) -> float:
        return float(1 / (1 + np.exp(-self._vector(votes, shape) @ self.weights)))


def train(found: DataFrame) -> dict[str, dict]:
    """Per added kind the classifier's state, from counts over all documents."""
    spans = found.select(F.explode("candidates").alias("c")).select("c.kind", "c.votes", "c.shape")
    counts = spans.groupBy("kind", "votes").count().collect()
    shapes = [r for kind in ADDED for r in spans.where(F.col("kind") == kind).groupBy("kind", "votes", "shape").count().orderBy(F.col("count").desc(), "votes", "shape").limit(PATTERNS).collect()]
    out = {}
    for kind in ADDED:
        patterns = sorted((r["votes"], r["count"]) for r in counts if r["kind"] == kind)
        chance, _, _ = reliabilities(patterns)
        rows = [(r["votes"], r["shape"], chance[r["votes"]], r["count"]) for r in shapes if r["kind"] == kind]
        if rows:
            out[kind] = vars(SpanClassifier(rows))
    return out


def detect(docs: DataFrame, threshold: float = 0.5) -> DataFrame:
    """doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans, n_secret, n_local_phone, n_person for every row."""
    found = staged(found_spans(docs), "pii-found")
    model = docs.sparkSession.sparkContext.broadcast(train(found))
    names = ["doc_id", *(f"n_{k}" for k in KINDS), "base_sha256", "spans", *(f"n_{k}" for k in ADDED)]
    types = ["long"] * 5 + ["string"] * 2 + ["long"] * len(ADDED)
    schema = pa.schema([(n, pa.string() if t == "string" else pa.int64()) for n, t in zip(names, types, strict=True)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        models = {}
        for kind, state in model.value.items():
            models[kind] = SpanClassifier.__new__(SpanClassifier)
            models[kind].__dict__.update(state)
        order = {k: i for i, k in enumerate(KINDS + ADDED)}
        memo: dict[tuple[str, str, str], float] = {}
        for b in batches:
            if not b.num_rows:
                continue
            digest, spans, added = [], [], []
            for base, extra in zip(b.column(5).to_pylist(), b.column(6).to_pylist(), strict=True):
                digest.append(hashlib.sha256(base.encode()).hexdigest())
                here = [(int(s), order[k], int(e)) for k, s, e in (x.split(":") for x in base.split(",") if x)]
                mine = []
                for c in extra:
                    key = (c["kind"], c["votes"], c["shape"])
                    if key not in memo:
                        memo[key] = models[key[0]].probability(*key[1:]) if key[0] in models else 0.0
                    if memo[key] >= threshold:
                        mine.append((c["start"], order[c["kind"]], c["end"]))
                added.append([sum(k == order[a] for _, k, _ in mine) for a in ADDED])
                spans.append(",".join(f"{(KINDS + ADDED)[k]}:{s}:{e}" for s, k, e in sorted(here + mine)))
            yield batch(schema, *(b.column(i) for i in range(5)), digest, spans, *([x[i] for x in added] for i in range(len(ADDED))))

    return found.mapInArrow(run, ", ".join(f"{n} {t}" for n, t in zip(names, types, strict=True)))


def op2_pii(spark, sf_dir: str) -> DataFrame:
    return detect(table(spark, sf_dir, "documents"))
