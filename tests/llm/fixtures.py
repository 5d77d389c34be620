"""Small documents with nulls, empty and very long texts, ties, repeated rows and columns whose names clash."""

import random

CLASH = "rid string, name string, level string, pos string, d1 string, _rk string, _id string, _text string, _more string, h string, key string, place string, range string, copy string, fp string, least string, root string, n string, quality string"


def texts():
    rng = random.Random(5)
    words = ["the", "Ände", "and", "of", "über", "ing", "Tion", "for", "naïve", "☃", "re", "with"]
    say = lambda n: " ".join(rng.choice(words) + rng.choice(["", "a", "er", "on", "is"]) for _ in range(n))
    passage, body = say(130), say(400)
    out = [
        None, "", "", " \n\t ", "one", "ONE", "Two words", "a b c d", body, body, body.upper(), body[:900] + "x" + body[901:], passage, say(50) + passage + say(60), say(70) + " " + passage,
        passage[:390], "Und " * 700, "und " * 700, say(1500), say(4000), body + " " + body, "é" * 500, "É" * 500, "word" * 400, "a  b\n\n c \t", say(12), say(30),
    ]
    return out + [say(rng.randrange(1, 300)) for _ in range(25)]


def rows():
    t = texts()
    ids = list(range(100, 100 + len(t)))
    random.Random(2).shuffle(ids)
    return [(i, x, "en", "s", None if x is None else len(x)) for i, x in zip(ids, t)]


def hard_rows():
    """As above with null and repeated ids, and rows that repeat wholly."""
    r = rows()
    return r + [(None, "null id", None, None, None), (None, "null id", None, None, None), (r[8][0], r[8][1], "en", "s", 1), (r[8][0], "other text under the same id", "en", "s", 1), r[18]]


def documents(spark, data, clash=True):
    base = "doc_id long, text string, lang string, source string, n_chars long"
    if not clash:
        return spark.createDataFrame(data, base).repartition(3)
    extra = tuple("x" for _ in CLASH.split(", "))
    return spark.createDataFrame([(*r, *extra) for r in data], f"{base}, {CLASH}").repartition(3)


def empty(spark):
    return spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long")


def fold(text):
    return (text or "").translate({c: c + 32 for c in range(65, 91)})
