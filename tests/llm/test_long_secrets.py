"""Credentials of any length are one span."""

import random
import string

from pyspark.sql import functions as F

from cellshift.llm import pii


def test_long_credentials_are_found_and_redacted_whole(spark):
    rng = random.Random(9)
    letters = string.ascii_letters + string.digits + "_-"
    rows = []
    for i, n in enumerate((40, 200, 201, 600, 5000, 50_000)):
        rows.append((2 * i, 'token = "' + "".join(rng.choice(letters) for _ in range(n)) + '" end'))
        rows.append((2 * i + 1, "the key " + "".join(rng.choice("0123456789abcdef") for _ in range(n)) + " end"))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    found = docs.select("doc_id", "text", F.transform(pii.candidates(F.col("text")), lambda x: F.struct(x["kind"].alias("kind"), x["start"].alias("start"), x["end"].alias("end"))).alias("c"))
    for r in found.collect():
        kind, start, end = ("secret", 0, len(r["text"]) - 4) if r["doc_id"] % 2 == 0 else ("key", 8, len(r["text"]) - 4)
        assert (pii.KINDS.index(kind), start, end) in {tuple(c) for c in r["c"]}, r["doc_id"]
    clean = pii.redact(docs, pii.boost([(x, y, 1) for x, y in pii.SEED_CELLS])).filter("doc_id % 2 = 0").collect()
    assert {r["text"] for r in clean} == {"<secret> end"}
