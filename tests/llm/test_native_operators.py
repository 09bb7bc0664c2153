"""Packing, chat formatting, sharding, personal data and the pipeline: brute force and edge cases."""

import hashlib
import json
import random
import re
import zlib
from collections import defaultdict
from itertools import combinations

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from cellshift.llm import chat, packing, pii, queries, sharding
from tests.conftest import SF

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
ODD = [(None, "no id here", "en", "s", 1), (1, None, None, None, None), (2, "", "en", "s", 0), (3, "word " * 3000, "en", "s", 3), (5, "a b c", "en", "s", 5), (5, "a b c", "en", "s", 5)]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame([(*r, "clash") for r in ODD], DOCS + ", shard string")


# --- packing --------------------------------------------------------------------------------------------------------------------------


def test_boundaries_are_optimal():
    rng = random.Random(1)
    for _ in range(30):
        lengths = sorted(rng.randint(0, 30) for _ in range(rng.randint(1, 25)))
        cells = [(x, lengths.count(x), x * lengths.count(x)) for x in sorted(set(lengths))]
        k = rng.randint(1, 4)
        edges = packing.optimal_boundaries(cells, k)
        tops = [c[0] for c in cells]
        best = min(packing.padding_of(cells, sorted({*e, tops[-1]})) for n in range(k) for e in combinations(tops, n))
        assert len(edges) <= k and packing.padding_of(cells, edges) == best
    assert packing.optimal_boundaries([]) == []


def test_packing_of_the_table(spark):
    rows = queries.op1_packing(spark, SF).collect()
    docs = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{SF}/documents.parquet").collect()}
    assert len(rows) == len(docs)
    batches = defaultdict(list)
    for r in rows:
        assert r["n_tokens"] == len(re.findall(r"[^\x20\x09-\x0D]+", docs[r["doc_id"]])) and r["padding"] == r["pad_to"] - r["n_tokens"] >= 0
        batches[r["bucket"], r["batch"]].append(r)
    for (bucket, _), part in batches.items():
        assert sorted(r["slot"] for r in part) == list(range(len(part)))
        assert len(part) * part[0]["pad_to"] <= packing.TOKEN_BUDGET or len(part) == 1
    for bucket in {b for b, _ in batches}:
        own = sorted(k for b, k in batches if b == bucket)
        assert own == list(range(len(own)))  # no gaps, and only the last may be short
        assert len({len(batches[bucket, k]) for k in own[:-1]}) <= 1


def test_packing_edges(spark, odd):
    rows = packing.pack(odd, budget=1000).collect()
    assert len(rows) == len(ODD) and packing.pack(odd.limit(0)).count() == 0
    assert sorted(r["n_tokens"] for r in rows) == [0, 0, 3, 3, 3, 3000]
    cells = packing.histogram(spark.range(200_000).select((F.col("id") * 50).alias("n_tokens")))
    assert len(cells) <= packing.EXACT_LENGTHS + 24 * packing.STEP and sum(c[1] for c in cells) == 200_000 and cells[-1][0] == 199_999 * 50


def test_a_repeated_id_spreads(spark):
    many = spark.range(3000).select(F.lit(None).cast("long").alias("doc_id"), F.lit("a b c").alias("text"))
    rows = packing.pack(many, budget=30).collect()
    assert len({(r["batch"], r["slot"]) for r in rows}) == 3000 and max(r["batch"] for r in rows) == 299
    shards = sharding.external_shuffle(many, shards=4, buckets=5).collect()
    assert len({r["shard"] for r in shards}) == 1 and len({r["bucket"] for r in shards}) == 5
    assert sorted(r["slot"] for r in shards) == list(range(3000))
    sizes = sharding.buckets_per_shard(many, 4, bucket_bytes=3000)
    assert sorted(sizes) == [1, 1, 1, 21]  # a hot shard has more buckets: 3,000 records of 21 bytes


# --- sharding -------------------------------------------------------------------------------------------------------------------------


def test_sharding(spark, odd):
    rows = queries.op8_external_shuffle(spark, SF).collect()
    docs = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{SF}/documents.parquet").collect()}
    slots = defaultdict(list)
    for r in rows:
        raw = docs[r["doc_id"]].encode()
        assert (r["size"], r["text_crc32"], r["law"]) == (len(raw) + 16, zlib.crc32(raw), "key") and 0 <= r["shard"] < 40
        assert r["grown_shard"] in (r["shard"], 40)
        slots[r["shard"]].append(r["slot"])
    assert len(rows) == len(docs) and all(sorted(s) == list(range(len(s))) for s in slots.values())
    again = sharding.external_shuffle(spark.read.parquet(f"{SF}/documents.parquet").repartition(7), bucket_bytes=sharding.BUCKET_BYTES)
    assert again.select("doc_id", "shard", "slot").exceptAll(queries.op8_external_shuffle(spark, SF).select("doc_id", "shard", "slot")).count() == 0
    more = sharding.external_shuffle(spark.read.parquet(f"{SF}/documents.parquet"), shards=41)
    moved = {r["doc_id"]: r["shard"] for r in more.collect()}
    assert all(moved[r["doc_id"]] == r["grown_shard"] for r in rows)
    many = sharding.external_shuffle(spark.read.parquet(f"{SF}/documents.parquet"), shards=3, buckets=5).collect()
    assert len({r["bucket"] for r in many}) == 5
    for s in range(3):
        order = [r["doc_id"] for r in sorted((r for r in many if r["shard"] == s), key=lambda r: r["slot"])]
        assert order != sorted(order)
    rows = sharding.external_shuffle(odd, shards=2).collect()
    assert len(rows) == len(ODD) and sharding.external_shuffle(odd.limit(0)).count() == 0


def test_written_shards(spark, odd, tmp_path):
    sharding.write_shards(odd, str(tmp_path / "out"), shards=3)
    back = spark.read.parquet(str(tmp_path / "out"))
    assert back.count() == len(ODD) and back.select("doc_id", "text").exceptAll(odd.select("doc_id", "text")).count() == 0


# --- personal data --------------------------------------------------------------------------------------------------------------------

PATTERNS = (("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"), ("card", r"[0-9]([\x20-]?[0-9])+"), ("phone", r"\+[0-9][\x20().0-9-]+[0-9]"))


def plain_base(text):
    out = []
    for kind, p in PATTERNS:
        for m in re.finditer(p, text or ""):
            d = re.sub("[^0-9]", "", m[0])
            if kind == "ip" and any(int(x) > 255 for x in m[0].split(".")):
                continue
            if kind == "card" and (not 16 <= len(d) <= 19 or sum((2 * int(c) - 9 if int(c) > 4 else 2 * int(c)) if i % 2 else int(c) for i, c in enumerate(reversed(d))) % 10):
                continue
            if kind == "phone" and not 8 <= len(d) <= 15:
                continue
            out.append(f"{kind}:{m.start()}:{m.end()}")
    return out


def test_base_spans_against_plain(spark):
    rng = random.Random(5)
    bits = ["a.b@c.d", "x@y", "a@b.c@d.e", "a@b.c%x@d.e", "1.2.3.4", "1.2.3.4.5.6.7.8", "999.1.1.1", "0000001.2.3.4", "4111 1111 1111 1111", "4111-1111-1111-1111", "4111111111111112", "+1 (183) 555-1276", "+1 2", "+", "é", " ", "-", ".", "\n", "12", "@", "ü@ü.de", "日本"]
    texts = ["".join(rng.choice(bits) + rng.choice(("", " ", "é")) for _ in range(rng.randint(0, 12))) for _ in range(300)]
    texts += [None, "", "1" * 30_000, "1 " * 20_000, "a" * 30_000 + "@", "1." * 9_000, "+" * 3_000 + "1" * 20]
    texts += ["".join(rng.choice("0123 -.+@ab") for _ in range(60)) for _ in range(300)]
    df = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string")
    model = pii.fit(df)
    got = {r["doc_id"]: r for r in pii.detect(df, model).select("doc_id", pii.listed(F.col("base")).alias("base"), pii.listed(F.col("spans")).alias("spans")).collect()}
    for i, t in enumerate(texts):
        want = plain_base(t)
        assert got[i]["base"] == ",".join(want), t and t[:80]
        spans = [s for s in got[i]["spans"].split(",") if s]
        assert set(want) <= set(spans) and len(set(spans)) == len(spans)
        taken = sorted((int(s.split(":")[1]), int(s.split(":")[2])) for s in spans if s not in want)
        assert all(a[1] <= b[0] for a, b in zip(taken, taken[1:]))


def test_personal_data_of_the_table(spark):
    docs = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{SF}/documents.parquet").collect()}
    for r in queries.op10_personal_data(spark, SF).collect():
        base = plain_base(docs[r["doc_id"]])
        assert r["base_sha256"] == hashlib.sha256(",".join(base).encode()).hexdigest()
        assert (r["n_email"], r["n_ip"], r["n_card"], r["n_phone"]) == tuple(sum(s.startswith(k + ":") for s in base) for k, _ in PATTERNS)


def test_boosting_separates_cells():
    cells = [((k, cue, s, 1, 1, 0, 0), int(cue and s), 50) for k in (4, 5, 8) for cue in (0, 1) for s in (0, 1)]
    model = pii.boost(cells)
    assert all((model.margin_of(x) > 0) == bool(y) for x, y, _ in cells)
    # thresholds come from the held cells: where the format says nothing there, nothing of the kind is accepted
    mixed = [((4, 1, 1, 1, 1, 0, 0), 1, 10), ((4, 1, 1, 1, 1, 0, 0), 0, 10), ((5, 1, 1, 1, 1, 0, 0), 1, 10)]
    told = pii.report(pii.boost(cells, mixed), mixed)
    assert told["secret"] == (0, 0, 10) and told["key"] == (10, 10, 10)


def test_evidence_against_plain(spark):
    rows = [("iban", "GB82 WEST 1234 5698 7654 32", 1), ("iban", "GB82 WEST 1234 5698 7654 33", 0), ("iban", "DE89370400440532013000", 1), ("number", "4111 1111 1111 1111", 1), ("number", "4111 1111 1111 1112", 0), ("ssn", "000-12-3456", 0), ("ssn", "123-45-6789", 1)]
    rows += [("secret", 'token = "aaaaaaaaaaaa1"', 0), ("secret", 'token = "q7Zp2xV9kLm4Tr8w"', 1), ("spelled", "joe [at] site [dot] org", 1), ("spelled", "meet [at] noon [dot] then", 0), ("ip6", "1:2:3:4:5:6:7:8", 1), ("ip6", "10:20:30:40", 0), ("local_phone", "(212) 555-1234", 1), ("local_phone", "112 555 1234", 0)]
    df = spark.createDataFrame([(pii.KINDS.index(k), m, y) for k, m, y in rows], "kind int, m string, y int")
    got = df.select("m", "y", pii.evidence(F.struct("kind", "m")).alias("got")).collect()
    assert [(r["m"], r["got"]) for r in got] == [(r["m"], r["y"]) for r in got]


def test_added_spans_and_redaction(spark, odd):
    text = 'log in with token = "abc123def456ghi7" or mail joe [at] site [dot] org, call 555-123-4567; see a@b.com.'
    df = spark.createDataFrame([(1, text, "en", "s", len(text)), (2, None, None, None, None), (3, "nothing", "en", "s", 7)], DOCS)
    model = pii.fit(df)
    spans = pii.detect(df, model).select(pii.listed(F.col("spans")).alias("s")).first()["s"]
    assert "secret:" in spans and "email:" in spans
    out = {r["doc_id"]: r for r in pii.redact(df, model).collect()}
    assert "abc123def456" not in out[1]["text"] and "a@b.com" not in out[1]["text"] and out[1]["n_chars"] == len(out[1]["text"])
    assert out[2]["text"] is None and out[3]["text"] == "nothing"
    own = df.withColumn("base", F.lit("mine")).withColumn("spans", F.lit(7))
    assert pii.redact(own, model).filter("base = 'mine' AND spans = 7").count() == 3 and pii.redact(own, model).columns == own.columns
    assert pii.detect(odd, model).count() == len(ODD) and pii.detect(odd.limit(0), pii.fit(odd.limit(0))).count() == 0


# --- chat -----------------------------------------------------------------------------------------------------------------------------


def test_tool_calls_of_json_messages(spark):
    call = lambda *cs: json.dumps({"tool_calls": [{"id": i, "name": n, "arguments": json.dumps(a)} for i, n, a in cs]})
    told = lambda i, c: json.dumps({"tool_call_id": i, "content": c})
    rows = [
        (1, 0, "user", "hi"), (1, 1, "assistant", call(("a", "add", {"y": 2, "x": 1}), ("b", "add", {"x": "1"}))), (1, 2, "tool", told("a", 'three "3"\n')), (1, 3, "tool", told("zz", "lost")),
        (2, 5, "assistant", call(("p", "add", {"x": 1, "y": {"$ref": "q"}}))), (2, 9, "assistant", call(("q", "add", {"x": 1, "y": 1}))), (2, 10, "tool", told("p", "late")),
        (3, 1, "assistant", call(("m", "add", {"x": {"$ref": "n"}}))), (3, 2, "assistant", call(("n", "add", {"x": {"$ref": "m"}}))),
        (None, None, "assistant", call(("k", "add", {"x": 1, "y": 1}))), (4, 0, "assistant", "no json"), (4, 1, "tool", None), (1, 1, "assistant", call(("a", "add", {"y": 2, "x": 1}))),
    ]
    df = spark.createDataFrame([(*r, "extra") for r in rows], "conv_id long, turn long, role string, text string, status string")
    schema = {"add": {"x": ("integer", True), "y": ("integer", False)}}
    got = {(r["conv_id"], r["call_id"]): r for r in chat.link(*chat.tool_messages(df), schema).collect()}
    a = got[1, "a"]
    assert (a["status"], a["valid"], a["repeats"]) == ("linked", True, 3)
    assert a["json"] == '{"arguments":{"x":1,"y":2},"id":"a","name":"add","result":"three \\"3\\"\\n"}' and json.loads(a["json"])["result"] == 'three "3"\n'
    assert (got[1, "b"]["status"], got[1, "b"]["valid"]) == ("no_result", False) and got[1, "zz"]["status"] == "no_call"
    assert got[2, "q"]["position"] < got[2, "p"]["position"] and not got[2, "p"]["valid"]  # p refers to q, which comes later in time
    assert got[3, "m"]["cyclic"] and got[3, "n"]["cyclic"] and not got[2, "p"]["cyclic"]
    assert got[None, "k"]["position"] == 0
    for conv in (1, 2, 3):
        own = sorted(r["position"] for k, r in got.items() if k[0] == conv)
        assert own == list(range(len(own)))
    assert chat.link(*chat.tool_messages(df.limit(0)), schema).count() == 0


def test_chains_of_any_length_and_circles(spark):
    """Calls that refer to later ones, each to the next: a chain is settled however long, a circle and what refers to it is marked."""
    n = 130
    call = lambda conv, i, *to: (conv, i, f"c{i}", "add", "{}", [f"c{x}" for x in to])
    rows = [call(1, i, *([i + 1] if i < n - 1 else [])) for i in range(n)]
    rows += [call(2, 0, 1), call(2, 1, 2), call(2, 2, 1), call(2, 3), call(2, 4, 3, 0), call(3, 5, 5), call(4, 9, 3, 1), call(4, 3, 1), call(4, 1)]
    calls = spark.createDataFrame(rows, "conv_id long, turn long, call_id string, name string, arguments string, after array<string>")
    results = spark.createDataFrame([], "conv_id long, turn long, call_id string, content string")
    got = {(r["conv_id"], r["call_id"]): r for r in chat.link(calls, results).collect()}
    assert [got[1, f"c{i}"]["position"] for i in range(n)] == list(range(n))[::-1] and not any(got[1, f"c{i}"]["cyclic"] for i in range(n))
    assert {k for k, r in got.items() if r["cyclic"]} == {(2, "c0"), (2, "c1"), (2, "c2"), (2, "c4"), (3, "c5")}
    assert [got[4, f"c{i}"]["position"] for i in (1, 3, 9)] == [0, 1, 2]


def test_calls_without_a_turn(spark):
    calls = spark.createDataFrame([(1, None, f"n{i}", "reply", "{}", []) for i in range(300)] + [(1, 4, "x", "reply", "{}", [])], "conv_id long, turn long, call_id string, name string, arguments string, after array<string>")
    got = {r["call_id"]: r["position"] for r in chat.link(calls, spark.createDataFrame([], "conv_id long, turn long, call_id string, content string")).collect()}
    assert sorted(got.values()) == list(range(301)) and got["x"] == 300


def test_replies_against_sql(spark, duck):
    got = queries.op5_tool_calls(spark, SF)
    cols = sorted(got.columns)
    want = duck.sql(queries.OP5_SQL)
    names = want.columns
    assert sorted(tuple(str(r[c]) for c in cols) for r in got.collect()) == sorted(tuple(str(dict(zip(names, r))[c]) for c in cols) for r in want.fetchall())


def test_long_conversations_are_ranked_in_ranges(spark):
    df = spark.range(5000).select(F.lit(1).cast("long").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") % 2 == 0, "user").otherwise("assistant").alias("role"), F.lit("t").alias("text"))
    got = chat.link(*chat.reply_messages(df)).select("position", "call_turn").collect()
    assert sorted(r["position"] for r in got) == list(range(2500)) and all(r["call_turn"] == 2 * r["position"] for r in got)


# --- pipeline -------------------------------------------------------------------------------------------------------------------------


def test_pipeline(spark, odd):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    columns, sizes = docs.columns, [docs.count()]
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, SF)
        assert docs.columns == columns
        path = spark.sparkContext.getCheckpointDir() + f"/stage-{name}"
        docs.write.mode("overwrite").parquet(path)
        docs = spark.read.parquet(path)
        sizes.append(docs.count())
    assert sizes[0] >= sizes[1] > sizes[2] > sizes[3] == sizes[4] > 0
    kept = {r["doc_id"]: r["text"] for r in docs.collect()}
    assert not any(plain_base(t) for t in kept.values())
    leaked = {r["doc_id"] for r in queries.op7_string_tiling(spark, SF).collect()}
    assert not leaked & kept.keys()
    comp = {r["doc_id"]: r["component_id"] for r in queries.op9_simhash(spark, SF).collect()}
    assert len({comp[i] for i in kept}) == len(kept)
    assert corpus_pipeline.run(spark, SF).count() == len(kept)
    # columns that are named like the operators' own stay what they are
    own = odd.withColumns({c: F.lit(c) for c in ("score", "lang_pred", "bits", "margin", "base", "spans", "node", "size", "key", "unit", "row")})
    for name, stage in corpus_pipeline.STAGES:
        some = stage(spark, own, SF)
        assert some.count() <= len(ODD) and stage(spark, own.limit(0), SF).count() == 0
        if name != "packing":
            assert some.columns == own.columns and some.filter("score <> 'score' OR base <> 'base' OR `row` <> 'row' OR shard <> 'clash'").count() == 0
