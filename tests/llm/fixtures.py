"""Small tables with the awkward rows that every operator must take."""

import random

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, level int, name string, node long, size long, copies long, rank long"


def docs(spark, extra=(), seed=1):
    """Null and empty texts, blanks, repeated rows and ids, null ids, one very long text, columns whose names operators use inside."""
    rnd = random.Random(seed)
    word = lambda: "".join(rnd.choice("abcdefgh") for _ in range(rnd.randint(1, 7)))
    base = [" ".join(word() for _ in range(rnd.randint(5, 60))) for _ in range(25)]
    long = " ".join(word() for _ in range(30_000))
    rows = [(i, t) for i, t in enumerate(base)]
    rows += [(100, None), (101, ""), (102, " \t\n"), (103, None), (104, "x"), (105, "é ü ß"), (106, base[0]), (107, base[0]), (3, base[3]), (3, "other text of a repeated id"), (None, base[1]), (None, None), (None, None), (108, long), (109, long + " tail"), (110, "a\nb\na\n\nb")]
    rows += list(extra)
    langs, sources = ["en", "de", None], ["s1", "s2", "s3", None]
    full = [(i, t, langs[k % 3], sources[k % 4], None if t is None else len(t), k, None, 7, k, 1, None) for k, (i, t) in enumerate(rows)]
    return spark.createDataFrame(full, SCHEMA)


def labels(spark, n=200):
    rows = [(i, int(i % 5 != 0), int(i % 7 == 0)) for i in range(n)] + [(None, 1, 1), (1, None, None), (2, 1, 0), (2, 1, 0)]
    return spark.createDataFrame(rows, "doc_id long, quality int, toxic int")
