"""Small document tables with every awkward case."""

import random
import re
import string

WORD = re.compile("[^\x20\x09-\x0d]+")
LOW = str.maketrans(string.ascii_uppercase, string.ascii_lowercase)
SCHEMA = "doc_id long, text string, lang string, source string, n_chars int"


def docs(spark, rows, schema=SCHEMA):
    """rows: (doc_id, text) or (doc_id, text, source)."""
    full = [(r[0], r[1], "en", r[2] if len(r) > 2 else "s", len(r[1] or "")) for r in rows]
    return spark.createDataFrame(full, schema)


def lower(text):
    return (text or "").translate(LOW)


def words(text):
    return WORD.findall(text or "")


def prose(seed, n, vocabulary=400):
    r = random.Random(seed)
    return " ".join("".join(r.choice("bcdfglmnprst") + r.choice("aeiou") for _ in range(r.randint(1, 4))) if r.random() > 0.3 else f"w{r.randrange(vocabulary)}" for _ in range(n))


#: Null, empty, blank, repeated, tied, very long, and odd characters.
def awkward():
    long = prose(1, 20_000)
    return [
        (1, None), (2, ""), (3, " \t\r\n\x0b "), (4, "one"), (5, prose(5, 60)), (6, prose(5, 60)), (7, prose(5, 60)), (8, long), (9, long),
        (10, "éß 中文 \U0001f600 café x"), (11, "a\n\na\na"), (12, "A B C D E F"), (13, "a b c d e f"), (None, prose(5, 60)), (14, prose(14, 300) + "\n" + prose(5, 60)),
    ]


class Groups:
    """Union-find with the smallest member as name."""

    def __init__(self, members):
        self.up = {m: m for m in members}

    def find(self, x):
        while self.up[x] != x:
            x = self.up[x]
        return x

    def join(self, a, b):
        a, b = self.find(a), self.find(b)
        self.up[max(a, b)] = min(a, b)
