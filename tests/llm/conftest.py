import pytest
from pyspark.sql import SparkSession


@pytest.fixture(scope="session")
def spark():
    s = (
        SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    s.sparkContext.setLogLevel("ERROR")
    yield s


@pytest.fixture(scope="session")
def docs(spark):
    """Plain, copied, near-copied, junk, null, empty and repeated rows."""
    import random

    r = random.Random(1)
    bits = "th er on an re in ti es or ne la le de en".split()
    word = lambda: "".join(r.choice(bits) for _ in range(r.randint(1, 3)))
    rows = []
    for i in range(60):
        rows.append((i, " ".join(word() for _ in range(r.randint(30, 90))), "en" if i % 3 else "fr", f"src{i % 4}"))
    base = rows[5][1].split()
    for i in range(60, 70):  # near copies
        w = list(base)
        w[3] = word() + str(i)
        rows.append((i, " ".join(w), "en", "src0"))
    rows += [(70, rows[7][1], "en", "src1"), (71, None, "en", None), (72, "", None, "src2"), (73, "Tiny text", "en", "src2"), (74, "x " * 300, "en", "src3"), (75, rows[9][1].upper(), "fr", "src1")]
    rows += [rows[11], (None, " ".join(word() for _ in range(40)), "en", "src0")]
    return spark.createDataFrame([(a, b, c, d, None if b is None else len(b)) for a, b, c, d in rows], "doc_id long, text string, lang string, source string, n_chars long")


@pytest.fixture(scope="session")
def empty(docs):
    return docs.where("false")
