import random
import re

from pyspark.sql import types as T

DOCS = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("lang", T.StringType()), T.StructField("source", T.StringType()), T.StructField("n_chars", T.LongType())])
EXTRA = T.StructType([*DOCS.fields, *(T.StructField(x, T.StringType()) for x in ("id", "key", "h", "n", "hashes", "score", "component", "label", "start", "u", "v"))])


def docs_frame(spark, rows, extra=False):
    """rows: (doc_id, text[, lang, source])."""
    full = [(r[0], r[1], *(r[2:] or ("en", "src1")), len(r[1]) if r[1] is not None else None) for r in rows]
    if extra:
        return spark.createDataFrame([(*r, *(["x"] * 11)) for r in full], EXTRA)
    return spark.createDataFrame(full, DOCS)


def words(text):
    return re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))


def sentence(rng, n, vocabulary=400):
    return " ".join(f"w{rng.randrange(vocabulary)}" for _ in range(n))


def corpus(seed=3, n=80):
    """Texts with copies, near copies, shared lines, null, empty, blank and long ones."""
    rng = random.Random(seed)
    rows = [(i, "\n".join(sentence(rng, rng.randrange(3, 30)) for _ in range(rng.randrange(1, 8)))) for i in range(n)]
    base = rows[5][1]
    rows += [(100 + i, base) for i in range(5)]
    for i in range(8):
        w = base.split(" ")
        w[rng.randrange(len(w))] = f"changed{i}"
        rows.append((200 + i, " ".join(w)))
    rows += [(300, None), (301, ""), (302, " \n\t "), (303, "one"), (304, "ONE"), (305, "Two words"), (306, sentence(rng, 20000)), (None, base), (None, None)]
    line = "A line that MANY documents share with others"
    rows += [(400 + i, f"{sentence(rng, 5)}\n  {line if i % 2 else line.lower()}\t\n{sentence(rng, 5)}\n{line}") for i in range(6)]
    rows += [(7, rows[7][1]), (406, "é" * 19 + "\n" + "é" * 20), (407, "é" * 20), (408, "é" * 20 + "\r\n\n"), (409, "é" * 20)]
    return rows
