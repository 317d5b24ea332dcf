"""Small hostile documents: nulls, empty and blank texts, repeats, near copies, long texts, and columns named like internals."""

import random

from pyspark.sql import types as T

CLASHING = ["_mix", "_quality", "_n_entities", "_n_lines", "_n_dropped", "_ka", "split"]
SCHEMA = T.StructType(
    [
        T.StructField("doc_id", T.LongType()),
        T.StructField("text", T.StringType()),
        T.StructField("lang", T.StringType()),
        T.StructField("source", T.StringType()),
        T.StructField("n_chars", T.LongType()),
        T.StructField("_c", T.StringType()),
        T.StructField("_size", T.IntegerType()),
        T.StructField("__in0", T.StringType()),
        T.StructField("token", T.StringType()),
        *[T.StructField(c, T.StringType()) for c in CLASHING],
    ]
)


def rows(seed: int = 7) -> list[tuple]:
    r = random.Random(seed)
    vocabulary = ["the", "of", "and", "Aéro", "naïve", "x1", "don't", "—", "日本語", "foo#bar", "###", "end.", "It's", "a b", "<|endoftext|>", "9,000"] + [f"w{i}" for i in range(300)]

    def text(n):
        return "".join(r.choice(vocabulary) + r.choice([" ", " ", " ", "\n", "  ", "\t", " \n "]) for _ in range(n))

    texts = [None, "", "   \n\t ", "one", "one two three", "One two THREE", "\n", "a b c d e", "a b c d e f"]
    texts += [text(r.randint(5, 400)) for _ in range(40)]
    base = ("lorem ipsum dolor sit amet " * 3 + " ".join(f"q{i}" for i in range(120))).split()
    for k in range(12):  # near copies: a chain in which the ends are far apart
        words = list(base)
        for j in range(k):
            words[10 + 9 * j] = f"changed{j}"
        texts.append(" ".join(words))
    texts += [texts[12]] * 6 + [text(9000)] + ["same line\n" * 30]
    line = "Home | About | Contact"
    out = []
    for i, t in enumerate(texts):
        t = f"{line}\n{t}" if t and i % 3 == 0 and len(t) > 20 else t
        out.append((i * 3, t, [None, "en", "fr"][i % 3], [None, "", "src1", "src2", "src1"][i % 5], None if t is None else len(t), "c", i, "in", "tok", *CLASHING))
    return out + [out[15], out[15]]


def frame(spark, data=None):
    return spark.createDataFrame(rows() if data is None else data, SCHEMA).repartition(3)


def labels(spark, data=None):
    ids = [x[0] for x in rows()] if data is None else data
    return spark.createDataFrame([(i, int(i % 7 != 0), 0) for i in ids] + [(None, 1, 0), (3, 0, 0)], "doc_id long, quality int, toxic int")
