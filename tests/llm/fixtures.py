"""Documents with every awkward case: nulls, empties, copies, repeated ids, long and odd texts."""

import random

from pyspark.sql import types as T

SCHEMA = T.StructType(
    [
        T.StructField("doc_id", T.LongType()),
        T.StructField("text", T.StringType()),
        T.StructField("lang", T.StringType()),
        T.StructField("source", T.StringType()),
        T.StructField("n_chars", T.LongType()),
        T.StructField("k1", T.StringType()),  # clashes with the engine's own names
        T.StructField("fp", T.StringType()),
        T.StructField("data", T.StringType()),
    ]
)


def words(r, n, size=400):
    return [("w%d" % r.randrange(size)) if r.random() < 0.9 else r.choice(["é!", "Ünï", "$5", "||", "日本語", "Σίσυφος"]) for _ in range(n)]


def texts(seed=1):
    r = random.Random(seed)
    base = words(r, 300)
    passage = " ".join(words(r, 70))
    out = [None, "", "   \n\t ", "one", "Two words", "a b c d e f g h i j k", "\x1c odd \x0b space\x0c end\x1f"]
    out += [" ".join(base)] * 4
    for k in (1, 2, 3, 5, 8):
        near = list(base)
        for _ in range(k):
            near[r.randrange(len(near))] = "edit%d" % k
        out.append(" ".join(near))
    for k in range(6):
        out.append(" ".join(words(r, 20 + 15 * k)) + "\n" + passage + "\n" + " ".join(words(r, 12)))
    out.append("\n".join(["same line again and again"] * 30))
    out.append("ab" * 400)
    out.append("z" * 333)
    out.append(" ".join(words(r, 6000, 3000)))
    out.append("x" * 5000 + " " + passage)
    out.append(passage + " tail " + passage)
    for k in range(10):
        out.append(" ".join(words(r, r.randrange(1, 200))))
    return out


def rows(seed=1):
    t = texts(seed)
    out = [(i * 3 - 5, x, ["en", "fr", None][i % 3], None if i % 4 == 0 else "s", None, "a", "b", "c") for i, x in enumerate(t)]
    out.append(out[8])  # a repeated row
    out.append((None, t[7], None, None, None, None, None, None))
    out.append((None, "nobody's text here", None, None, None, None, None, None))
    return out


def frame(spark, data=None):
    return spark.createDataFrame(rows() if data is None else data, SCHEMA).repartition(3)
