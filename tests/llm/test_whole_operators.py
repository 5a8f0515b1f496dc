"""Cases of the training-data operators that a partial job would miss."""

import numpy as np
from pyspark.sql import functions as F

from echotrace.llm import minhash, mixing, rules, substrings, topk


def test_each_fence_rejects_alone(spark):
    """A text that passes the base rule and lies outside one fence alone goes; its group stays."""
    word = lambda i: "abcdefghijklmnopqrstuvwxy"[i % 25] + "abcdefghijklmnopqrstuvwxy"[i // 25 % 25] + "zzz"
    plain = [(i, " ".join(word(i * 7 + j) for j in range(100))) for i in range(300)]
    again = " ".join(word(j) for j in range(100)) + " " + " ".join(word(j) for j in range(6))  # 12 of 106 words: 113 per mille
    odd = {
        1001: ("rep", again),
        1002: ("sym", plain[0][1] + " " + "#" * 40),
        1003: ("dup", "\n".join(x for j in range(90) for x in (word(j), *(["same"] if j % 5 == 0 else [])))),
        1004: ("wlen", " ".join(word(j) * 4 for j in range(100))),
        1005: ("wlen", " ".join(chr(0x4E00 + j) for j in range(100))),
    }
    docs = spark.createDataFrame([(i, t, "en", "s") for i, t in plain + [(i, t) for i, (_, t) in odd.items()]], "doc_id long, text string, lang string, source string")
    judged = {r["doc_id"]: r for r in rules.judge(docs).collect()}
    assert not any(judged[i]["base_failed"] for i in odd) and all(judged[i]["kept"] for i, _ in plain)
    assert [i for i in odd if judged[i]["kept"]] == []


def test_top_k_of_repeated_queries(spark):
    """A query vector that occurs more than k times loses no neighbour."""
    rng = np.random.default_rng(3)
    far = [(i, [float(x) for x in rng.integers(-3, 4, 4)]) for i in range(1, 36)]
    rows = [(40, [3.0, 3.0, 3.0, 3.0])] * 25 + far
    got = [tuple(r) for r in topk.top_k(spark.createDataFrame(rows, "vec_id long, embedding array<float>"), F.col("vec_id") == 40, k=20).orderBy("rank").collect()]
    score = sorted((-sum(int(64 * x) * 192 for x in v), i) for i, v in far)[:20]  # the row is answered once
    assert [(q, r, i, -s) for q, r, i, s in got] == [(40, n + 1, i, s) for n, (s, i) in enumerate(score)]
    best, _ = topk.dual_search(topk.CoverTree(np.full((1, 4), 192)), np.array([40]), topk.CoverTree(np.array([[int(64 * x) for x in v] for _, v in rows])), np.array([i for i, _ in rows]), 20)
    assert list(zip((-best.score[0]).tolist(), best.id[0].tolist())) == sorted((-sum(int(64 * x) * 192 for x in v), i) for i, v in far)[:20]


def test_rows_without_id_stay(spark):
    """Null ids are rows like others in near-dedup, substring dedup and mixing; so are texts that share an id."""
    word = lambda n: " ".join(f"w{n}x{j}" for j in range(60))
    rows = [(None, word(1)), (None, word(2)), (None, word(2)), (5, word(3)), (None, word(3)), (7, word(4)), (7, word(5)), (3, word(5)), (None, word(6) + word(1)[:250]), (None, None)]
    docs = spark.createDataFrame([(*r, "s") for r in rows], "doc_id long, text string, source string")
    kept = sorted(((r["doc_id"], r["text"]) for r in minhash.keep_one(docs).collect()), key=str)
    assert kept == sorted([(None, word(1)), (None, word(2)), (5, word(3)), (7, word(4)), (3, word(5)), (None, word(6) + word(1)[:250]), (None, None)], key=str)
    two = docs.where(F.col("text").isin(word(1), word(6) + word(1)[:250])).unionByName(spark.createDataFrame([(9, word(1)[:250], "s")], docs.schema))
    assert sorted(r["n_removed"] for r in substrings.measure(two).collect()) == [250, 250, 250]
    many = spark.range(400).select(F.lit(None).cast("long").alias("doc_id"), F.concat(F.lit("text "), "id").alias("text"), F.lit("s").alias("source"))
    mixed = mixing.replicate(many, {}, scale=2.0)
    assert 700 < mixed.count() < 900 and mixed.where("shuffle_key is null").count() == 0 and mixed.columns[:3] == many.columns
    assert mixed.select("text", "n_copies", "copy").distinct().count() == mixed.count()


def test_crowded_bucket_stays_rows_of_hulls(spark, monkeypatch):
    """A passage in many surroundings: no table of the refinement grows by the starts of a hull, and no repeat is lost."""
    rng = np.random.default_rng(11)
    noise = lambda n: bytes(rng.integers(97, 123, n, dtype=np.uint8)).decode()
    long, short, n = noise(230), noise(190), 60
    rows = [(i, noise(150) + (long if i % 2 else short) + noise(150)) for i in range(n)]
    made, plain = {}, substrings.stored

    def counted(df, name="table", *args):
        out = plain(df, name, *args)
        made[name] = max(made.get(name, 0), out.count())
        return out

    monkeypatch.setattr(substrings, "stored", counted)
    got = {r["doc_id"]: (r["n_removed"], r["n_spans"]) for r in substrings.measure(spark.createDataFrame(rows, "doc_id long, text string"), crowd=4).collect()}
    seen = {}
    for i, t in rows:
        for p in range(len(t) - 199):
            seen.setdefault(t[p : p + 200], []).append((i, p))
    marks = {i: set() for i, _ in rows}
    for places in seen.values():
        for i, p in places if len(places) > 1 else []:
            marks[i].update(range(p, p + 200))
    assert got == {i: (len(m), int(bool(m))) for i, m in marks.items()} and got[1][0] >= 230
    # an anchor has about 70 starts: rows of starts would be thirty times as many
    assert made["halves"] and max(made[k] for k in made if k != "anchors") <= 6 * n
