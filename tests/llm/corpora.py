"""A small corpus with hard cases: nulls, empty and long texts, copies, equal rows, clashing extra columns."""

import random
import re

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, size long, fp string, place string, key string, block int, w string"
WORDS = re.compile(r"[^\x20\x09-\x0D]+")


def rows(seed=5, n=60):
    rng = random.Random(seed)
    vocabulary = ["".join(rng.choice("abcdeéß") for _ in range(rng.randint(1, 7))) for _ in range(300)]
    passage = " ".join(rng.choice(vocabulary) for _ in range(40))
    texts = []
    for i in range(n):
        body = " ".join(rng.choice(vocabulary) for _ in range(rng.randint(15, 120)))
        if i % 5 == 0:
            body = body[: len(body) // 2] + " " + passage + " " + body[len(body) // 2 :]
        if i % 7 == 0:
            body = body.replace(" ", "\n", 3).upper()
        texts.append(body)
    texts[10] = texts[3]
    texts[20] = texts[3] + " tail"
    texts[11] = None
    texts[12] = ""
    texts[13] = " \t\n "
    texts[14] = "one two"
    texts[15] = "ab " * 4000
    texts[16] = 'mail a.b@c.de token = "0c497b5014f705c0be648d68b816f88c209136eb" 1.2.3.4 +1 (222) 333-4444 4111111111111111 pwd: Xy7#kQ9!z2'
    out = [(i, t, "en", f"s{i % 4}" if i % 9 else None, len(t or ""), 1, "x", "y", "z", 2, "w") for i, t in enumerate(texts)]
    out.append(out[5])
    out.append((None, "a text without id", None, None, None, None, None, None, None, None, None))
    return out


def frame(spark, data=None):
    return spark.createDataFrame(rows() if data is None else data, SCHEMA)


def empty(spark):
    return spark.createDataFrame([], SCHEMA)
