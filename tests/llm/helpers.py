"""Small documents with every awkward case, and plain references."""

import hashlib
import random
import re

WORD = re.compile(r"[^\x20\x09-\x0D]+")
SYLLABLES = ["the", "in", "er", "tion", "ou", "heid", "ä", "que", "st", "on", "re", "an"]


def prose(rng, n, caps=True):
    words = ["".join(rng.choice(SYLLABLES) for _ in range(rng.randint(1, 3))) for _ in range(n)]
    return " ".join(w.capitalize() if caps and i % 9 == 0 else w for i, w in enumerate(words))


def documents(n=60, seed=1):
    rng = random.Random(seed)
    rows = []
    for i in range(n):
        rows.append([i, prose(rng, rng.randint(1, 120)), rng.choice(["en", "de", None]), rng.choice(["a", "b", "ä", None])])
    rows[5][1] = None
    rows[6][1] = ""
    rows[7][1] = "\x0b\t \n\x0c\r "
    rows[8][1] = rows[20][1]
    rows[9][1] = rows[20][1] + " extra"
    rows[10][1] = "  one two\x85three  \U0001f600 "
    rows[11][1] = prose(rng, 6000)
    rows[12][1] = rows[30][1] + "\n" + rows[31][1] + "\n" + rows[30][1]
    rows.append([20, rows[20][1], "en", "a"])
    rows.append([None, rows[21][1], "en", "a"])
    rows.append([None, "nothing like it", None, None])
    return [tuple(r) for r in rows]


SCHEMA = "doc_id bigint, text string, lang string, source string, _mark string, spans int, n int, u string, rate double"


def frame(spark, rows):
    """With extra columns whose names clash with inner ones."""
    return spark.createDataFrame([(*r, "x", 1, 2, "y", 0.5) for r in rows], SCHEMA)


def sha(text):
    return hashlib.sha256(text.encode()).hexdigest()


def rowset(df, *columns):
    return sorted((tuple(r[c] for c in columns) for r in df.select(*columns).collect()), key=repr)


def oracle(sql, **tables):
    import duckdb

    con = duckdb.connect()
    for name, table in tables.items():
        con.register(name, table)
    return con.sql(sql)
