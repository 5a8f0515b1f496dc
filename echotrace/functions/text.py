"""Sentences and shingle paragraphs as built-in column expressions; no Python on the hot path.

A sentence ends at a period, or at the 150th character where no period came before. Blanks are collapsed first; pieces
without content (nothing, or a lone period) are not sentences. A shingle paragraph is three sentences, with or without
overlap.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

MAX_SENTENCE = 150
WIDTH = 3
BLANKS = "[ \\t\\r\\n\\f]+"


def sentence_pattern(max_len: int = MAX_SENTENCE) -> str:
    return f"[^.]{{0,{max_len - 1}}}\\.|[^.]{{1,{max_len}}}"


def sentences(text: Column | str, max_len: int = MAX_SENTENCE, fold_case: bool = False) -> Column:
    """ARRAY<STRING> of the sentences; NULL for NULL."""
    text = F.col(text) if isinstance(text, str) else text
    flat = F.trim(F.regexp_replace(F.lower(text) if fold_case else text, BLANKS, " "))
    pieces = F.transform(F.regexp_extract_all(flat, F.lit(sentence_pattern(max_len)), F.lit(0)), lambda s: F.trim(s))
    return F.filter(pieces, lambda s: (s != "") & (s != "."))


def shingle_array(sents: Column | str, mode: str = "overlap", width: int = WIDTH, tail: str = "drop") -> Column:
    """ARRAY<STRING> of shingle paragraphs of a sentence array. mode overlap | disjoint; tail keep also gives the short
    rest of the disjoint mode."""
    sents = F.col(sents) if isinstance(sents, str) else sents
    if mode not in ("overlap", "disjoint"):
        raise ValueError("mode: overlap or disjoint")

    def build(s: Column) -> Column:
        last = F.size(s) if mode == "disjoint" and tail == "keep" else F.size(s) - F.lit(width) + 1
        starts = F.sequence(F.lit(1), F.greatest(last, F.lit(1)), F.lit(1 if mode == "overlap" else width))
        return F.when(last >= 1, F.transform(starts, lambda i: F.array_join(F.slice(s, i, F.lit(width)), " "))).otherwise(F.array().cast("array<string>"))

    return bound(sents, build)


def bound(value: Column, build: Callable[[Column], Column]) -> Column:
    """build(value) with the value computed once a row: a lambda variable holds it, so that the optimizer can't paste its
    expression into an inner loop."""
    return F.element_at(F.transform(F.array(value), build), 1)


def signature(shingles: Column | str, match: str = "bag") -> Column:
    """Key under which documents are identical: bag (with repeats), sequence (in order) or set."""
    shingles = F.col(shingles) if isinstance(shingles, str) else shingles
    form = {"bag": lambda: F.array_sort(shingles), "sequence": lambda: shingles, "set": lambda: F.array_sort(F.array_distinct(shingles))}
    if match not in form:
        raise ValueError("match: bag, sequence or set")
    return F.md5(F.array_join(form[match](), "\u0001").cast("binary"))


def shingle_key(shingle: Column | str, key: str = "md5") -> Column:
    """What travels for a shingle: its text, its md5, or two 64-bit hashes (for volumes where width counts)."""
    shingle = F.col(shingle) if isinstance(shingle, str) else shingle
    forms = {"text": lambda: shingle, "md5": lambda: F.md5(shingle.cast("binary")), "xx128": lambda: F.struct(F.xxhash64(shingle).alias("hi"), F.xxhash64(shingle, F.lit(1)).alias("lo"))}
    if key not in forms:
        raise ValueError("key: text, md5 or xx128")
    return forms[key]()


def bag_common(a: Column, b: Column) -> Column:
    """Size of the bag intersection of two string arrays."""
    return F.aggregate(F.array_distinct(a), F.lit(0), lambda n, x: n + F.least(F.size(F.filter(a, lambda y: y == x)), F.size(F.filter(b, lambda y: y == x))))


def html_text(html: Column | str) -> Column:
    """Visible text of a page: scripts, styles, comments and tags go, the common entities are decoded."""
    out = F.col(html) if isinstance(html, str) else html
    for pattern, to in HTML_STEPS:
        out = F.regexp_replace(out, pattern, to)
    return F.trim(F.regexp_replace(out, BLANKS, " "))


#: Patterns that remove markup and decode entities, in this order.
HTML_STEPS = [
    ("(?is)<script[^>]*>.*?</script>", " "), ("(?is)<style[^>]*>.*?</style>", " "), ("(?s)<!--.*?-->", " "), ("(?s)<[^>]*>", " "),
    ("&nbsp;", " "), ("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&copy;", "(c)"), ("&middot;", "-"), ("&amp;", "&"),
]


def register_functions(spark: SparkSession) -> None:
    """SQL names: text_sentences(text), shingles_overlap(text), shingles_disjoint(text), bag_similarity(a, b, measure).

    Spark pastes arguments and bodies wherever a name stands; arrays are bound to lambda variables, so that none is
    computed anew for every element of another."""
    flat = f"trim(regexp_replace(t, r'{BLANKS}', ' '))"
    sents = f"filter(transform(regexp_extract_all({flat}, r'{sentence_pattern()}', 0), x -> trim(x)), x -> x <> '' AND x <> '.')"
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION text_sentences(t STRING) RETURNS ARRAY<STRING> RETURN {sents}")
    for name, step in (("overlap", 1), ("disjoint", WIDTH)):
        spark.sql(
            f"CREATE OR REPLACE TEMPORARY FUNCTION shingles_{name}(t STRING) RETURNS ARRAY<STRING> RETURN element_at(transform(array(text_sentences(t)), s -> CASE WHEN size(s) >= {WIDTH} "
            f"THEN transform(sequence(1, size(s) - {WIDTH - 1}, {step}), i -> array_join(slice(s, i, {WIDTH}), ' ')) ELSE CAST(array() AS ARRAY<STRING>) END), 1)"
        )
    # one of each common shingle by hashing; more of it can only be common where both sides repeat it
    again = lambda v: f"transform(array(array_sort({v})), w -> array_distinct(filter(w, (x, i) -> i > 0 AND x = get(w, i - 1))))[0]"
    more = f"aggregate(array_intersect({again('p.a')}, {again('p.b')}), 0, (n, x) -> n + least(size(filter(p.a, y -> y = x)), size(filter(p.b, y -> y = x))) - 1)"
    common = f"size(array_intersect(p.a, p.b)) + {more}"
    shares = (
        "try_divide(q.c, CASE m WHEN 'max' THEN greatest(size(q.a), size(q.b)) WHEN 'min' THEN least(size(q.a), size(q.b)) "
        "WHEN 'jaccard' THEN size(q.a) + size(q.b) - q.c WHEN 'dice' THEN (size(q.a) + size(q.b)) / 2 END)"
    )
    bound_ = f"transform(array(named_struct('a', a, 'b', b)), p -> named_struct('a', p.a, 'b', p.b, 'c', {common}))"
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION bag_similarity(a ARRAY<STRING>, b ARRAY<STRING>, m STRING) RETURNS DOUBLE RETURN element_at(transform({bound_}, q -> {shares}), 1)")
