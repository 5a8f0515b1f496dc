"""The training-data operators against libraries, brute force and SQL, with the odd inputs that each must take."""

import hashlib
import re
import zlib
from collections import defaultdict

import numpy as np
import pytest

from echotrace.llm import bpe, minhash, mixing, quality, registry, rules, substrings, token_counts, token_files, topk, toxicity
from tests.conftest import SF

_tokenizer_assets = pytest.importorskip("echotrace._tokenizer_assets")
ODD = [
    (1, None, "en", "a"), (2, "", "en", None), (3, " \n\t ", None, "a"), (4, "x" * 30_000, "en", "a"), (5, "it's we'll  'tis 'S\n\n a'b é日本 <|endoftext|>!! ١٢", "de", "b"), (6, "same words here again and again and again", "en", "a"),
    (6, "same words here again and again and again", "en", "a"), (7, "one two", "fr", "b"), (8, "the quick brown fox jumps over it " * 40, "en", "a"), (9, "the quick brown fox jumps over it " * 40, "en", "a"),
]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame([(*r, 1, "clash") for r in ODD], "doc_id long, text string, lang string, source string, th int, runs string")


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


def texts(df):
    return {r["doc_id"]: r["text"] or "" for r in df.select("doc_id", "text").collect()}


@pytest.mark.parametrize("name", sorted(registry.SQL))
def test_sql(name, same):
    same(registry.QUERIES[name], registry.SQL[name])


def brute_repeats(rows, length):
    seen = defaultdict(int)
    for t in rows:
        b = t.encode()
        for p in range(len(b) - length + 1):
            seen[b[p : p + length]] += 1
    out = []
    for t in rows:
        b = t.encode()
        mark = np.zeros(len(b) + 1, int)
        for p in range(len(b) - length + 1):
            if seen[b[p : p + length]] > 1:
                mark[p] += 1
                mark[p + length] -= 1
        gone = np.cumsum(mark)[:-1] > 0
        spans = int((gone[1:] & ~gone[:-1]).sum() + (gone[0] if len(gone) else 0))
        out.append((len(b), int(gone.sum()), spans, hashlib.sha256(np.frombuffer(b, np.uint8)[~gone].tobytes()).hexdigest()))
    return out


@pytest.mark.parametrize("crowd", [substrings.CROWD, 2])
def test_substrings(docs, crowd):
    want = dict(zip(texts(docs), brute_repeats(list(texts(docs).values()), 200), strict=True))
    assert {r[0]: tuple(r)[1:] for r in substrings.measure(docs, crowd=crowd).collect()} == want


def test_substrings_odd(odd):
    want = sorted(zip([r[0] for r in ODD], brute_repeats([r[1] or "" for r in ODD], 200), strict=True))
    assert sorted((r[0], tuple(r)[1:]) for r in substrings.measure(odd).collect()) == want
    kept = substrings.remove_repeats(odd)
    assert kept.columns == odd.columns and kept.count() == len(ODD)
    assert substrings.measure(odd.limit(0)).count() == 0


def test_bucket_refinement():
    data = np.frombuffer(bytes(np.random.default_rng(1).integers(97, 99, 3000, dtype=np.uint8)), np.uint8)
    starts = np.arange(0, 3000 - 16)
    got = substrings.refine_buckets(data, starts, (4, 8, 16))
    strings = [data[i : i + 16].tobytes() for i in starts]
    groups = lambda keys: sorted(tuple(v) for v in _groups(keys).values())
    assert groups(got.tolist()) == groups(strings)


def _groups(keys):
    out = defaultdict(list)
    for i, k in enumerate(keys):
        out[k].append(i)
    return out


def test_token_files(odd, spark):
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(_tokenizer_assets.path(token_files.VOCABULARY))
    got = sorted(token_files.read_segments(token_files.write_tokens(odd)).collect(), key=lambda r: r["start"])
    at = 0
    assert [r["doc_id"] for r in got] == [r[0] for r in ODD]
    by_id = {r[0]: r[1] for r in ODD}
    for r in got:
        ids = library.encode(by_id[r["doc_id"]] or "", add_special_tokens=False).ids + [1]
        assert (r["start"], r["n_tokens"], r["ids_crc32"]) == (at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        at += len(ids)


def test_token_files_of_whole_table(spark):
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(_tokenizer_assets.path(token_files.VOCABULARY))
    rows = {r["doc_id"]: r["text"] or "" for r in spark.read.parquet("/root/testdata/sf0.01/documents.parquet").collect()}
    at = 0
    for r in sorted(token_files.op2_token_files(spark, "/root/testdata/sf0.01").collect(), key=lambda r: r["doc_id"]):
        ids = library.encode(rows.pop(r["doc_id"]), add_special_tokens=False).ids + [1]
        assert (r["start"], r["n_tokens"], r["ids_crc32"]) == (at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        at += len(ids)
    assert not rows


def test_coder_round_trip_and_damage():
    ids = np.random.default_rng(2).zipf(1.3, 9000).clip(0, 49_407).astype(np.uint16)
    for n in (0, 1, 7, 512, 513, 9000):
        coded = token_files.encode_blocks(ids[:n], 512)
        assert (token_files.decode_blocks(coded, n, 512) == ids[:n]).all()
    whole = token_files.pack([3], [9000], ids, 512)
    assert (token_files.unpack(whole)[2] == ids).all()
    for at in (1, 9, 30, 45, -40, -2000):  # magic, header, index, blocks
        packed = bytearray(whole)
        packed[at] ^= 255
        with pytest.raises(ValueError):
            token_files.unpack(bytes(packed))


def test_bpe_and_counts(odd, docs):
    import base64

    import tiktoken
    from tokenizers import Tokenizer

    with open(_tokenizer_assets.path(bpe.VOCABULARY), "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    encoding = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    library = Tokenizer.from_file(_tokenizer_assets.path(token_counts.VOCABULARY))
    for df in (odd, docs):
        want = texts(df)
        for r in bpe.round_trip(df).collect():
            ids = encoding.encode_ordinary(want[r["doc_id"]])
            assert (r["n_tokens"], r["ids_sha256"]) == (len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest())
            assert r["decoded_sha256"] == hashlib.sha256(want[r["doc_id"]].encode()).hexdigest()
        for r in token_counts.count_tokens(df).collect():
            n = len(library.encode(want[r["doc_id"]], add_special_tokens=False).ids)
            assert (r["n_bytes"], r["n_tokens"], r["over_limit"]) == (len(want[r["doc_id"]].encode()), n, n > 1024)
    decoded = bpe.decode(bpe.encode(odd))
    assert all(bytes(r["bytes"]).decode() == texts(odd)[r["doc_id"]] for r in decoded.collect())


def shingle_set(text):
    w = re.findall(r"[^ \t\n\v\f\r]+", text or "")
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def brute_classes(rows):
    sets, parent = [(d, shingle_set(t)) for d, t in rows], {}

    def root(x):
        while parent.setdefault(x, x) != x:
            x = parent[x]
        return x

    for i, (a, s) in enumerate(sets):
        root(a)
        for b, t in sets[:i]:
            if s == t or (s or t) and len(s & t) >= 0.8 * len(s | t):
                u, v = root(a), root(b)
                parent[max(u, v)] = min(u, v)
    return sorted((d, root(d)) for d, _ in sets)


def test_near_duplicates(odd, docs):
    for df in (odd, docs):
        want = brute_classes([(r["doc_id"], r["text"]) for r in df.collect()])
        assert sorted((r["doc_id"], r["class_id"]) for r in minhash.classes(df).collect()) == want
    assert minhash.classes(odd.limit(0)).count() == 0


def test_weighted_signatures():
    rng = np.random.default_rng(3)
    shingles = rng.integers(0, 2**63, 60).astype(np.uint64)
    wa, wb = rng.integers(1, 6, 60).astype(float), rng.integers(1, 6, 60).astype(float)
    row = np.repeat([0, 1], 60)
    sign = minhash.signatures(row, np.concatenate([shingles, shingles]), np.concatenate([wa, wb]), 2, 512)
    assert abs((sign[0] == sign[1]).mean() - np.minimum(wa, wb).sum() / np.maximum(wa, wb).sum()) < 0.08


def auc(y, s):
    order = np.argsort(np.argsort(s))
    return (order[y == 1].sum() - y.sum() * (y.sum() - 1) / 2) / max(1, y.sum() * (len(y) - y.sum()))


@pytest.mark.parametrize(("name", "label", "least"), [("op5_quality", "quality", 0.9), ("op4_toxicity", "toxic", 0.9)])
def test_classifiers(spark, name, label, least):
    sf = "/root/testdata/sf0.1"
    rows = registry.QUERIES[name](spark, sf).join(spark.read.parquet(f"{sf}/labels.parquet"), "doc_id").where("held_out").select("score", label).collect()
    assert auc(np.array([r[1] for r in rows]), np.array([r[0] for r in rows])) >= least


def test_classifiers_odd(spark, odd):
    labels = spark.createDataFrame([(8, 1, 0), (5, 0, 1), (None, 1, 1), (4, None, None)], "doc_id long, quality int, toxic int")
    for module, label in ((quality, "quality"), (toxicity, "toxic")):
        for table in (labels, labels.limit(0)):
            scores = [r["score"] for r in module.score(odd, module.fit(odd, table, label)).collect()]
            assert len(scores) == len(ODD) and all(0 <= s <= 1 for s in scores)


def test_forward_backward():
    rng = np.random.default_rng(4)
    emission, move, start = rng.normal(size=300), rng.normal(size=(2, 2)), rng.normal(size=2)
    first = np.zeros(300, bool)
    first[[0, 1, 130, 299]] = True
    p, pairs, _ = toxicity.forward_backward(emission, first, move, start)
    bounds = [0, 1, 130, 299, 300]
    for a, b in zip(bounds, bounds[1:], strict=False):
        e = np.exp(np.column_stack([np.zeros(b - a), emission[a:b]]))
        f, g = [np.exp(start) * e[0]], [np.ones(2)]
        for t in range(1, b - a):
            f.append((f[-1] @ np.exp(move)) * e[t])
            f[-1] /= f[-1].sum()
        for t in range(b - a - 1, 0, -1):
            g.append(np.exp(move) @ (e[t] * g[-1]))
            g[-1] /= g[-1].sum()
        both = np.array(f) * np.array(g[::-1])
        assert np.allclose(p[a:b], both[:, 1] / both.sum(1))
    assert np.isclose(pairs[~first].sum(), 300 - 4)


def test_mixing_and_rules_odd(odd):
    mixed = mixing.replicate(odd, {"a": 0.5})
    assert set(odd.columns) <= set(mixed.columns) and mixing.replicate(odd.limit(0), {"a": 0.5}).count() == 0
    judged = {r["doc_id"]: r for r in rules.judge(odd).collect()}
    assert judged[1]["n_words"] == 0 and judged[1]["base_failed"] and judged[8]["n_repeat_words"] == 280 and rules.judge(odd.limit(0)).count() == 0


def test_rates(spark):
    docs = spark.range(20_000).selectExpr("id as doc_id", "'t' as text", "if(id % 4 = 0, 'a', 'b') as source")
    got = {r["source"]: r["n"] for r in mixing.replicate(docs, {"a": 0.5}, order=False).groupBy("source").count().withColumnRenamed("count", "n").collect()}
    assert abs(got["a"] - 10_000) < 400 and abs(got["b"] - 10_000) < 400


def test_top_k_odd(spark):
    rows = [(0, [1.0, 2.0]), (1, None), (2, [float("nan"), 1.0]), (3, [1.0]), (4, [1.0, 2.0]), (5, [None, 1.0]), (6, [1.0, 2.0]), (20, [float("inf"), 0.0])]
    df = spark.createDataFrame([(*r, "x") for r in rows], "vec_id long, embedding array<float>, score string")
    got = [tuple(r) for r in topk.top_k(df, topk.F.col("vec_id") % 20 == 0, k=2).orderBy("query_id", "rank").collect()]
    assert got == [(0, 1, 4, 64 * 64 * 5), (0, 2, 6, 64 * 64 * 5)]
    assert topk.top_k(df.limit(0), topk.F.col("vec_id") % 20 == 0).count() == 0


def brute_top(rows, k):
    """query vector's id, vector, and the list of (score, vec_id) of its k best."""
    usable = [(i, v) for i, v in rows if v is not None and all(x is not None and np.isfinite(x) for x in v)]
    whole = [(i, tuple(int(np.floor(64 * float(x))) for x in v)) for i, v in usable]
    out = []
    for i, q in sorted(set(r for r in whole if r[0] % 20 == 0)):
        best = sorted((-sum(a * b for a, b in zip(q, c, strict=False)), j) for j, c in whole if j != i)[:k]
        out += [(i, r + 1, j, -s) for r, (s, j) in enumerate(best)]
    return sorted(out)


def test_top_k_repeats_and_ties(spark):
    rng = np.random.default_rng(7)
    rows = [(int(i), [float(x) for x in rng.integers(-3, 4, 3)]) for i in range(150)]
    rows += [rows[0]] * 9 + [rows[40]] * 4 + [(60, [1.0, 0.0, 0.0]), (7, [3.0, 3.0, 3.0]), (7, [3.0, 3.0, 3.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").repartition(3)
    for size in (4096, 16):
        got = sorted(tuple(r) for r in topk.top_k(df, topk.F.col("vec_id") % 20 == 0, k=5, rows=size, sample=64, cells=4).collect())
        assert got == brute_top(rows, 5)


def test_dual_search_prunes_clusters():
    rng = np.random.default_rng(8)
    centres = rng.normal(size=(40, 16)) * 400
    points = np.floor(centres[rng.integers(0, 40, 6000)] + rng.normal(size=(6000, 16)) * 3)
    asked = np.floor(centres[rng.integers(0, 40, 400)] + rng.normal(size=(400, 16)) * 3)
    ids, own = np.arange(6000), np.arange(400) + 10_000
    best, count = topk.dual_search(topk.CoverTree(asked, 8), own, topk.CoverTree(points), ids, 10)
    scores = (asked @ points.T).astype(np.int64)
    for q in range(400):
        order = np.lexsort((ids, -scores[q]))[:10]
        assert best.id[q].tolist() == order.tolist() and best.score[q].tolist() == scores[q][order].tolist()
    assert count < 400 * 6000 / 8


def test_cover_tree_invariants():
    rng = np.random.default_rng(9)
    x = np.concatenate([rng.normal(size=(20, 4)) * 100 + c for c in rng.normal(size=(30, 4)) * 5000])
    tree = topk.CoverTree(x, 8)
    assert any(tree.children)
    for node, (a, b) in enumerate(tree.span):
        members = tree.order[a:b]
        away = np.sqrt(((x[members] - x[tree.centre[node]]) ** 2).sum(1))
        assert (away <= tree.radius[node]).all()
        kids = tree.children[node]
        if kids:
            assert sorted(i for k in kids for i in range(*tree.span[k])) == list(range(a, b))
            assert tree.centre[kids[0]] == tree.centre[node]  # nesting
            lead = x[[tree.centre[k] for k in kids]]
            gaps = np.sqrt(((lead[:, None] - lead[None]) ** 2).sum(2))[np.triu_indices(len(kids), 1)]
            assert (gaps > away.max() / 2 - 1e-6).all()  # separation
            assert max(tree.radius[k] for k in kids) <= away.max() / 2 + 0.01  # covering


def test_near_duplicates_rows_without_or_with_shared_ids(spark):
    base = " ".join(f"w{i}" for i in range(60))
    near = base.replace("w59", "other")
    rows = [(None, base), (5, near), (5, "a text of its own with seven words"), (9, "a text of its own with seven words"), (None, "nobody else has this text at all"), (3, None), (4, " ")]
    df = spark.createDataFrame([(*r, 1) for r in rows], "doc_id long, text string, class_id int")
    got = sorted(((r["doc_id"], r["class_id"]) for r in minhash.classes(df).collect()), key=str)
    assert got == sorted([(None, 5), (5, 5), (5, 5), (9, 5), (None, None), (3, 3), (4, 3)], key=str)
    kept = minhash.keep_one(df)
    assert sorted(kept.collect(), key=str) == sorted([r for r in df.collect() if r["text"] in (near, rows[2][1], rows[4][1], None) and not (r["text"] == rows[2][1] and r["doc_id"] == 9)], key=str)


def test_mixed_buckets_in_small_blocks(spark):
    rng = np.random.default_rng(11)
    words = [f"w{i}" for i in range(400)]
    centres = [list(rng.choice(words, 80)) for _ in range(4)]
    rows = []
    for i in range(120):
        w = list(centres[i % 4]) if i % 3 else list(centres[0])
        for at in rng.integers(0, 80, rng.integers(0, 5)):
            w[at] = str(rng.choice(words))
        rows.append((i, " ".join(w)))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    saved, minhash.GRID = minhash.GRID, 4
    try:
        got = sorted((r["doc_id"], r["class_id"]) for r in minhash.classes(df).collect())
    finally:
        minhash.GRID = saved
    assert got == brute_classes(rows)


def test_decode_by_offsets(odd):
    for begin, end in ((None, 5), (3, None), (2, 9), (7, 7), (40_000, 50_000)):
        got = {r["doc_id"]: bytes(r["bytes"]) for r in bpe.decode(bpe.encode(odd), begin=begin, end=end).collect()}
        assert got == {r[0]: (r[1] or "").encode()[begin:end] for r in ODD}


def test_long_runs_and_specials_counted_as_the_library_does(spark):
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(_tokenizer_assets.path(token_counts.VOCABULARY))
    rng = np.random.default_rng(12)
    special = library.get_added_tokens_decoder()[min(library.get_added_tokens_decoder())].content
    texts = ["".join(rng.choice(list("abcdest"), 9000)), "a" * 7001, "ab" * 3000 + special * 3 + "tail", special[:-1] + " " + special, "x" + special + special[1:], None]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for r in token_counts.count_tokens(df).collect():
        assert r["n_tokens"] == len(library.encode(texts[r["doc_id"]] or "", add_special_tokens=False).ids)


def test_empty_tables(spark, odd):
    none = odd.limit(0)
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert token_files.read_segments(token_files.write_tokens(none)).count() == 0
    assert bpe.round_trip(none).count() == bpe.decode(bpe.encode(none)).count() == token_counts.count_tokens(none).count() == 0
    for module, label in ((quality, "quality"), (toxicity, "toxic")):
        assert module.score(none, module.fit(none, labels, label)).count() == 0
    assert minhash.keep_one(none).count() == rules.apply_rules(none).count() == substrings.remove_repeats(none).count() == 0


def test_filters_keep_rows_without_ids_and_clashing_columns(spark, odd):
    rows = [(None, "one plain text of more than ten words that nobody would ever want to reject"), (None, "x"), (1, None)]
    df = spark.createDataFrame([(*r, "en", "a", 1, "k", 2) for r in rows], "doc_id long, text string, lang string, source string, _row int, kept string, n_words long")
    kept = rules.apply_rules(df).collect()
    assert [r["text"] for r in kept] == [rows[0][1]] and kept[0].asDict().keys() == set(df.columns)
    model = toxicity.Model({}, {}, toxicity.Field(), np.zeros(0))
    assert toxicity.filter_toxic(df, model).collect() == df.collect()


def test_poisson_above_any_small_rate(spark):
    docs = spark.range(20_000).selectExpr("id as doc_id", "'t' as text", "if(id < 400, 'a', 'b') as source")
    got = [r["n"] for r in mixing.replicate(docs, {"a": 0.8}, order=False).where("source = 'a'").groupBy("doc_id").agg(mixing.F.count("copy").alias("n")).collect()]
    n = np.array(got + [0] * (400 - len(got)))  # rate 40
    assert abs(n.mean() - 40) < 1.5 and 28 < n.var() < 54 and n.min() < 30
    for rate in (0.0, 0.3, 3.0, 40.0, 900.0, 250_000.0):
        row = mixing.distributions(spark.createDataFrame([("s", rate)], "source string, rate double")).first()
        sums = np.array(row["sums"])
        assert (np.diff(sums) >= 0).all() and abs(sums[-1] - 1) < 1e-9
        if rate:
            mean = row["first"] + (1 - sums).sum()
            assert abs(mean - rate) < 1e-5 * max(rate, 1)


def test_copies_are_globally_ordered(spark, docs):
    mixed = mixing.replicate(docs, mixing.TARGETS)
    keys = [r["shuffle_key"] for r in mixed.select("shuffle_key").collect()]
    assert keys == sorted(keys) and len(keys) == mixing.replicate(docs, mixing.TARGETS, order=False).count()


def test_every_fence_rejects(spark):
    rng = np.random.default_rng(13)
    plain = lambda: " ".join("".join(rng.choice(list("abcdefgh"), rng.integers(4, 8))) for _ in range(60))
    rows = [(i, plain(), "en", "a") for i in range(300)]
    words = [f"{x}{y}" for x in "klmnop" for y in "rstuvw"] * 2
    odd_texts = [" ".join(rng.choice(list("abcdefgh"), 60)), " ".join("x" * 30_000 for _ in range(1)) + " " + plain(), plain() + " #$%" * 20, " ".join([plain(), "we say it all again and", "we say it all again and"]), "\n".join(w for w in words)]
    rows += [(1000 + i, t, "en", "a") for i, t in enumerate(odd_texts)]
    judged = {r["doc_id"]: r for r in rules.judge(spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")).collect()}
    assert sum(judged[i]["kept"] for i in range(300)) >= 297
    assert not any(judged[1000 + i]["kept"] for i in range(len(odd_texts))), [judged[1000 + i] for i in range(len(odd_texts))]


def test_small_groups_lean_on_their_language(spark):
    rng = np.random.default_rng(14)
    text = lambda n: " ".join("".join(rng.choice(list("abcdefgh"), n)) for _ in range(40))
    rows = [(i, text(6), "en", "large") for i in range(1000)] + [(2000 + i, text(30), "en", "small") for i in range(3)]
    frame = lambda r: spark.createDataFrame(r, "doc_id long, text string, lang string, source string")
    verdicts = lambda r: {x["doc_id"]: x["kept"] for x in rules.judge(frame(r)).collect()}
    assert not any(verdicts(rows)[2000 + i] for i in range(3))  # three texts do not make a norm of their own
    many = rows + [(3000 + i, text(30), "en", "small") for i in range(800)]
    assert all(v for k, v in verdicts(many).items() if k >= 2000)


def test_calibration_rises():
    rng = np.random.default_rng(15)
    scores = np.round(rng.normal(size=3000), 2)
    labels = (rng.random(3000) < 1 / (1 + np.exp(-2 * scores))).astype(float)
    knots, levels = quality.isotonic(scores, labels)
    assert (np.diff(knots) > 0).all() and (np.diff(levels) > 0).all()
    # the pooled means are the least squares rising fit: against plain repeated pooling
    fit = np.interp(np.unique(scores), knots, levels)
    assert abs(np.average(levels, weights=np.histogram(scores, [-np.inf, *(knots[1:] + knots[:-1]) / 2, np.inf])[0]) - labels.mean()) < 0.02 and (np.diff(fit) >= 0).all()


def test_quality_model_against_plain_numpy(spark):
    sf = "/root/testdata/sf0.001"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    model = quality.fit(docs, labels)
    known = {r["doc_id"]: r["quality"] for r in labels.collect() if r["quality"] is not None and zlib.crc32(str(r["doc_id"]).encode()) % 3 != 1}
    rows = [(r["text"] or "", known[r["doc_id"]]) for r in docs.collect() if r["doc_id"] in known]
    raw = [t.encode() for t, _ in rows]
    x = quality.document_features(np.frombuffer(b"".join(raw), np.uint8), np.concatenate([[0], np.cumsum([len(r) for r in raw])]))
    y = np.array([q for _, q in rows], float)
    mean, spread = x.mean(0), np.maximum(x.std(0), 1e-3)
    draw = np.random.default_rng(quality.SEED)
    w = draw.normal(size=(x.shape[1], quality.FEATURES)) / (quality.BANDWIDTH * np.sqrt(x.shape[1]) / 2)
    z = np.column_stack([np.cos(np.clip((x - mean) / spread, -6, 6) @ w + draw.uniform(0, 2 * np.pi, quality.FEATURES)) * np.sqrt(2 / quality.FEATURES), np.ones(len(x))])
    weights = np.linalg.solve(z.T @ z + quality.RIDGE * np.diag([1.0] * quality.FEATURES + [1e-6]), z.T @ y)
    assert np.allclose(model.weights, weights, atol=1e-6)
    assert np.allclose(z @ weights, quality.fourier(x, model.mean, model.spread) @ model.weights, atol=1e-6)
    # cosines approximate the Gaussian kernel
    a, b = np.clip((x[:25] - mean) / spread, -6, 6), np.clip((x[25:50] - mean) / spread, -6, 6)
    wide = quality.BANDWIDTH * np.sqrt(x.shape[1]) / 2
    kernel = np.exp(-((a - b) ** 2).sum(1) / (2 * wide**2))
    assert np.abs((z[:25, :-1] * z[25:50, :-1]).sum(1) - kernel).mean() < 0.1


def test_toxicity_marginals_in_pieces_and_gradient():
    rng = np.random.default_rng(16)
    n = 5000
    emission, move, start = rng.normal(size=n), rng.normal(size=(2, 2)), rng.normal(size=2)
    first = rng.random(n) < 0.01
    first[0] = True
    whole = toxicity.forward_backward(emission, first, move, start)[0]
    assert np.allclose(whole, toxicity.marginals_in_pieces(emission, first, move, start, piece=256))
    # the normalisers of the tokens add up to that of the text, by brute force over all paths of short texts
    for a, b in ((0, 5), (5, 12)):
        e, f = emission[a:b], np.arange(b - a) == 0
        _, _, log_z = toxicity.forward_backward(e, f, move, start)
        total = 0.0
        for path in np.ndindex(*(2,) * (b - a)):
            total += np.exp(start[path[0]] + sum(move[u, v] for u, v in zip(path, path[1:], strict=False)) + sum(x for x, s in zip(e, path, strict=True) if s))
        assert np.isclose(log_z.sum(), np.log(total))


def test_toxic_spans_point_at_planted_words(spark):
    rng = np.random.default_rng(17)
    clean = [f"word{i}" for i in range(200)]
    rows = []
    for i in range(400):
        w = list(rng.choice(clean, 40))
        if i % 4 == 0:
            at = int(rng.integers(2, 36))
            w[at : at + 2] = ["vile", "scumword"]
        rows.append((i, " ".join(w), int(i % 4 == 0)))
    docs = spark.createDataFrame([r[:2] for r in rows], "doc_id long, text string")
    labels = spark.createDataFrame([(r[0], r[2]) for r in rows], "doc_id long, toxic int")
    scored = {r["doc_id"]: r for r in toxicity.score(docs, toxicity.fit(docs, labels), spans=True).collect()}
    for i, text, toxic in rows:
        found = [text[a:b] for a, b in scored[i]["spans"]]
        assert found == (["vile scumword"] if toxic else []), (i, found)
        assert (scored[i]["score"] >= toxicity.THRESHOLD) == bool(toxic)
