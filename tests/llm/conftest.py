import random

import pytest

#: Names that operators use inside; the tables bring them too.
CLASH = "grp bigint, bucket string, key string, rep string, tie string, path string, cell int, side int, _tie string, _rank int, hashes string, h int, host string, length int, rule string"


def messy_rows():
    rng = random.Random(7)
    words = [f"w{i}" for i in range(400)]
    base = " ".join(rng.choice(words) for _ in range(120))
    near = base.split()
    near[50] = "changed"
    passage = " ".join(rng.choice(words) for _ in range(60))
    texts = [
        None,
        "",
        "   \n\t ",
        "one two",
        "one two",
        base,
        base,
        " ".join(near),
        base.upper(),
        passage + " " + " ".join(rng.choice(words) for _ in range(80)),
        " ".join(rng.choice(words) for _ in range(80)) + "\n" + passage,
        "same " * 90,
        "Ünï cödé “quotes” \u2028 and\u00a0spaces " * 12,
        " ".join(rng.choice(words) for _ in range(30_000)),
        "tail " + passage + " end",
    ]
    rows = [(i * 3, t, "en" if i % 2 else None, f"s{i % 3}", len(t) if t else None) for i, t in enumerate(texts)]
    rows.append((15, base, "en", "s0", len(base)))  # a repeated row
    rows.append((None, base, None, None, None))
    rows.append((None, "null id " + passage, "de", None, None))
    return rows


@pytest.fixture(scope="session")
def messy(spark):
    n = len(CLASH.split(", "))
    rows = [(*r, *([None] * n)) for r in messy_rows()]
    return spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint, " + CLASH).repartition(3)


@pytest.fixture(scope="session")
def empty(messy):
    return messy.where("false")


@pytest.fixture(scope="session")
def documents(spark, small):
    return spark.read.parquet(f"{small}/documents.parquet")
