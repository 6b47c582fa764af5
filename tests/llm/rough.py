"""Documents of the awkward kinds: nulls, empty, blank, very long, ties, repeats, odd characters, clashing names."""

import random

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, size long, kept string, fingerprint string, file string, row long, sequence_id long, score string"


def words(n, seed=0, vocabulary=400):
    r = random.Random(seed)
    return " ".join("".join(r.choice("abcdefghij") for _ in range(r.randint(2, 7))) if r.random() < 0.3 else f"w{r.randint(0, vocabulary)}" for _ in range(n))


PASSAGE = words(60, 99)


def rows():
    texts = [
        (1, None), (2, ""), (3, " \t\n\x0b\x0c\r "), (4, "one"), (5, "One"), (6, "ONE"), (7, words(40, 1)), (8, words(40, 1)), (9, words(40, 1).upper()),
        (10, words(3000, 2)), (11, words(80, 3) + " " + PASSAGE), (12, PASSAGE + "\n" + words(70, 4)), (13, words(50, 5) + "\n" + PASSAGE + "\n" + words(50, 6)),
        (14, "same " * 100), (15, "İstanbul ÀÉ ß 東京  x　y é \U0001f600 ends\x1c"), (16, "<|endoftext|> [INST] </s> don't it's a.b,c"), (17, "x" * 5000),
        (18, words(3000, 2)), (19, words(200, 7)), (19, words(200, 7)), (None, words(30, 8)), (None, None), (20, words(200, 7) + " tail"),
        (-5, "a b c d e f g h"), (21, "mail a.b@c.example.com, ip 10.0.0.1 card 4111 1111 1111 1111 phone +1 (555) 010-9999 end"),
    ]
    return [(i, t, "en", [None, "s1", "s2", "é"][k % 4], 7, -1, "x", "y", "f", 3, 9, "z") for k, (i, t) in enumerate(texts)]


def frame(spark):
    return spark.createDataFrame(rows(), SCHEMA)


def empty(spark):
    return spark.createDataFrame([], SCHEMA)
