"""Small tables with nulls, empty and long texts, ties, repeated rows and clashing columns."""

import random

SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint, row int, at string, n bigint, component string"


def rows(extra=()):
    r = random.Random(7)
    word = lambda: "".join(r.choice("abcdeé") for _ in range(r.randint(1, 6)))
    passage = " ".join(word() for _ in range(60))
    texts = [None, "", " ", "one", "Two words", "\n\n", "tabs\tand\r\nlines  and   spaces ", passage, passage.upper(), passage]
    for i in range(30):
        body = [word() for _ in range(r.randint(1, 120))]
        if i % 3 == 0:
            at = r.randint(0, len(body))
            body[at:at] = passage.split()
        texts.append(" ".join(body) + ("\nshared footer line" if i % 2 else ""))
    near = [word() for _ in range(150)]
    for i in range(5):
        copy = list(near)
        copy[i * 7] = "zz"
        texts.append(" ".join(copy))
    texts += ["word " * 3000, "x" * 5000, "日本語の文章です。" * 20, "a\u0000b  c", "é İI"]
    texts += list(extra)
    out = [(i * 3, t, "en", "s" if i % 4 else None, None if t is None else len(t), 1, "at", 5, "c") for i, t in enumerate(texts)]
    return [*out, out[9], out[9]]  # repeated rows


def frame(spark, extra=()):
    return spark.createDataFrame(rows(extra), SCHEMA).repartition(3)


def empty(spark):
    return spark.createDataFrame([], SCHEMA)
