"""Texts and frames for the tests of this folder."""

WORDS = ("the of and to in is that for was with on as are by this be at from or an it not have which one all their has been but were "
         "more when who will would there what some other about into than them these two may then do first any my now such like our over").split()

TYPES = "doc_id long, text string, lang string, source string, n_chars long, bucket int, gram string, score double, n int"


def prose(rng, n):
    return " ".join(rng.choice(WORDS) + str(rng.randrange(40)) * (rng.random() < 0.5) for _ in range(n))


def frame(spark, texts, ids=None):
    ids = list(range(len(texts))) if ids is None else ids
    rows = [(i, t, "en", "s", None if t is None else len(t), 7, "g", 0.5, 3) for i, t in zip(ids, texts, strict=True)]
    return spark.createDataFrame(rows, TYPES)
