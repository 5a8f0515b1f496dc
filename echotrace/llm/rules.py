"""Quality rules with adaptive thresholds (operator 8).

The rule statistics of each text are counted in numpy on Arrow buffers. Instead of fixed cutoffs, every (language,
source) pair gets fences from quantile sketches of four per-mille metrics. A sketch is a histogram whose buckets hold a
whole number up to 512 each, and beyond that numbers that agree in their first 9 binary digits, so quantiles err by less
than 1 in 256 at any size. It merges by adding counts: partial sums leave every task, and a hot source costs no more than
a cold one. Only texts that pass the base rule are counted: the fences judge no others. A group's fence is drawn towards
that of its language as if the language added PRIOR texts to it, and the language's likewise towards that of everything,
so small groups are judged by their language without a switch. The fences are then joined back as a filter.

Defined cases: null or empty text: no words, so base_failed; null language or source: a group like any other; a null
doc_id is judged like others; repeated rows count and are judged each; empty table: empty result; extra columns are
ignored by the query and stay in `apply_rules`.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import TEXT_ROWS, mix64, only, small, span_hashes, stored, text_chunks, word_spans

#: The characters that count as symbols.
SYMBOLS = "#*$%&|<>"
WINDOW = 5
#: Leading binary digits that a bucket of a sketch keeps.
DIGITS = 9
#: Per metric: how far beyond the quartiles the fence lies, in quartile ranges, and the slack added to it. The base rule
#: lets 200 per mille of repeated words pass, so the slack of rep is well below that.
FENCES = {"sym": (4, 100), "dup": (4, 60), "rep": (4, 60), "wlen": (4, 20)}
#: Weight of the next wider group in a fence, in texts.
PRIOR = 200
BASE_COLUMNS = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]

_SYMBOL = np.isin(np.arange(256), np.frombuffer(SYMBOLS.encode(), np.uint8))


def _repeats(key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each entry: does its key occur twice or more; is it one of the later entries of its key."""
    order = np.argsort(key, kind="stable")
    same = key[order][1:] == key[order][:-1]
    many, later = np.zeros(len(key), bool), np.zeros(len(key), bool)
    many[order[1:]] = same
    later[order[1:]] = same
    many[order[:-1]] |= same
    return many, later


def text_statistics(data: np.ndarray, offsets: np.ndarray) -> dict[str, np.ndarray]:
    """The five counts of each text of a chunk."""
    n = len(offsets) - 1
    s, e, row = word_spans(data, offsets)
    letters = np.concatenate([[0], np.cumsum((data & 0xC0) != 0x80)])
    by_row = lambda rows, weights=None: np.bincount(rows, weights, minlength=n).astype(np.int64)
    symbols = np.concatenate([[0], np.cumsum(_SYMBOL[data])])

    breaks = np.flatnonzero(data == 10)
    line_row = np.concatenate([np.searchsorted(offsets, breaks, side="right") - 1, np.arange(n)])
    line_start = np.concatenate([breaks + 1, offsets[:-1]])
    order = np.argsort(line_start, kind="stable")
    # at one start, a text without bytes comes before the text that begins there
    order = order[np.lexsort((line_start[order] - offsets[line_row[order]], line_row[order]))]
    line_start, line_row = line_start[order], line_row[order]
    line_end = np.minimum(np.concatenate([line_start[1:] - 1, offsets[-1:]]), offsets[line_row + 1])
    line_end = np.maximum(line_end, line_start)
    last = np.concatenate([line_row[1:] != line_row[:-1], [True]]) if n else np.zeros(0, bool)
    line_end[last] = offsets[line_row[last] + 1]
    word_at = np.zeros(len(data) + 1, np.int64)
    word_at[s + 1] = 1
    word_at = np.cumsum(word_at)
    has_word = word_at[line_end] > word_at[line_start]
    ls, le, lr = line_start[has_word], line_end[has_word], line_row[has_word]
    _, again = _repeats(mix64(span_hashes(data, ls, le, 3) ^ mix64(lr, 5)))

    repeated = np.zeros(len(s), np.int64)
    if len(s) >= WINDOW:
        words = span_hashes(data, s, e, 1)
        with np.errstate(over="ignore"):
            grams = mix64(row[: len(s) - WINDOW + 1], 9)
            for k in range(WINDOW):
                grams = mix64(grams * np.uint64(0x9E3779B97F4A7C15) + words[k : len(s) - WINDOW + 1 + k], 2)
        whole = np.flatnonzero(row[: len(s) - WINDOW + 1] == row[WINDOW - 1 :])
        many, _ = _repeats(grams[whole])
        marks = np.zeros(len(s) + 1, np.int64)
        np.add.at(marks, whole[many], 1)
        np.add.at(marks, whole[many] + WINDOW, -1)
        repeated = (np.cumsum(marks)[:-1] > 0).astype(np.int64)
    return {
        "n_words": by_row(row),
        "word_chars": by_row(row, letters[e] - letters[s]),
        "n_symbols": symbols[offsets[1:]] - symbols[offsets[:-1]],
        "n_dup_lines": by_row(lr[again]),
        "n_repeat_words": by_row(row, repeated),
    }


def statistics(docs: DataFrame, *keep: str) -> DataFrame:
    """doc_id, lang, source, the kept long columns and the five counts of each text."""
    own = ["doc_id", "lang", "source", *keep]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, offsets, data in text_chunks(batches):
            counted = text_statistics(data, offsets)
            keys = [rows.column(rows.schema.get_field_index(c)) for c in own]
            yield pa.RecordBatch.from_arrays(keys + [pa.array(counted[c]) for c in BASE_COLUMNS], names=[*own, *BASE_COLUMNS])

    return only(docs, *own, "text").mapInArrow(run, "doc_id long, lang string, source string, " + ", ".join(f"{c} long" for c in [*keep, *BASE_COLUMNS]))


def _metric(numerator: Column) -> Column:
    return F.floor(numerator / F.greatest(F.col("n_words"), F.lit(1)))


def bucket(metric: str) -> Column:
    """The least number of the metric's bucket."""
    shift = f"greatest(length(bin({metric})) - {DIGITS}, 0)"
    return F.expr(f"shiftleft(shiftright({metric}, {shift}), {shift})")


def with_metrics(stats: DataFrame) -> DataFrame:
    return stats.withColumns({
        "sym": _metric(1000 * F.col("n_symbols")),
        "dup": _metric(1000 * F.col("n_dup_lines")),
        "rep": _metric(1000 * F.col("n_repeat_words")),
        "wlen": _metric(10 * F.col("word_chars")),
    })


def base_failed() -> Column:
    return (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))


def sketch(measured: DataFrame) -> DataFrame:
    """(lang, source, metric, bucket, n): one mergeable histogram a group and metric."""
    long = measured.select("lang", "source", F.explode(F.array(*[F.struct(F.lit(m).alias("metric"), bucket(m).alias("bucket")) for m in FENCES])).alias("m"))
    return long.groupBy("lang", "source", "m.metric", "m.bucket").agg(F.count(F.lit(1)).alias("n"))


def merge(sketches: DataFrame, *keys: str) -> DataFrame:
    return sketches.groupBy(*keys, "metric", "bucket").agg(F.sum("n").alias("n"))


def fences(sketches: DataFrame, *keys: str) -> DataFrame:
    """One row a group: its size and, per metric, the lower and upper fence. A group's histogram, which is bounded, becomes
    one sorted array; the quartiles come from a fold over it."""
    listed = sketches.groupBy(*keys, "metric").agg(F.sum("n").alias("total"), F.array_sort(F.collect_list(F.struct("bucket", "n"))).alias("all"))
    none = F.lit(None).cast("long")
    start = F.struct(F.lit(0).cast("long").alias("upto"), none.alias("q1"), none.alias("q3"))

    def step(acc: Column, x: Column) -> Column:
        upto = acc["upto"] + x["n"]
        reached = lambda q, times: F.when(acc[q].isNotNull(), acc[q]).when(4 * upto >= times * F.col("total"), x["bucket"])
        return F.struct(upto.alias("upto"), reached("q1", 1).alias("q1"), reached("q3", 3).alias("q3"))

    quartiles = listed.select(*keys, "metric", "total", F.aggregate("all", start, step).alias("q")).select(*keys, "metric", "total", "q.q1", "q.q3")
    out = [F.max("total").alias("group_rows")]
    for m, (times, slack) in FENCES.items():
        spread = times * (F.col("q3") - F.col("q1")) + slack
        out += [F.max(F.when(F.col("metric") == m, F.col("q1") - spread)).alias(f"{m}_lo"), F.max(F.when(F.col("metric") == m, F.col("q3") + spread)).alias(f"{m}_hi")]
    return quartiles.groupBy(*keys).agg(*out)


def _towards(own: Column, rows: Column, wider: Column, prior: int) -> Column:
    """The fence of a group drawn towards the wider group's; that one's where the group has no texts."""
    rows = F.coalesce(rows, F.lit(0)).cast("double")
    return (rows * F.coalesce(own, F.lit(0)).cast("double") + prior * wider.cast("double")) / (rows + prior)


def judge(docs: DataFrame, prior: int = PRIOR, *keep: str) -> DataFrame:
    """Counts, base_failed and kept of every text of `docs`; the counts are stored once and read twice."""
    measured = with_metrics(stored(statistics(docs, *keep), "rule-stats", TEXT_ROWS))
    sketches = stored(sketch(measured.where(~base_failed())), "rule-sketches")
    bounds = [f"{m}_{side}" for m in FENCES for side in ("lo", "hi")]
    everything = fences(merge(sketches.withColumn("everything", F.lit(1)), "everything"), "everything").first()
    out = measured
    for i, keys in enumerate([("lang", "source"), ("lang",)]):
        table = fences(sketches if i == 0 else merge(sketches, *keys), *keys)
        named = table.select(*[F.col(k).alias(f"_{k}") for k in keys], *[F.col(c).alias(f"{c}{i}") for c in ["group_rows", *bounds]])
        on = F.lit(True)
        for k in keys:
            on = on & out[k].eqNullSafe(named[f"_{k}"])
        out = out.join(small(named), on, "left").drop(*[f"_{k}" for k in keys])

    def fence(c: str) -> Column:
        wide = _towards(F.col(f"{c}1"), F.col("group_rows1"), F.lit(everything[c] if everything else 0), prior)
        return _towards(F.col(f"{c}0"), F.col("group_rows0"), wide, prior)

    failed = base_failed()
    inside = F.lit(True)
    for m in FENCES:
        inside = inside & (F.col(m) <= fence(f"{m}_hi"))
        if m == "wlen":
            inside = inside & (F.col(m) >= fence(f"{m}_lo"))
    return out.select("doc_id", *keep, *BASE_COLUMNS, failed.alias("base_failed"), (~failed & inside).alias("kept"))


def apply_rules(docs: DataFrame, prior: int = PRIOR) -> DataFrame:
    """The rows of `docs`, all columns, that the rules keep; a row is told by everything that its verdict hangs on."""
    keyed = docs.withColumn("_row", F.xxhash64(*[x for c in ("doc_id", "lang", "source", "text") for x in (docs[c].isNull(), docs[c])]))
    kept = judge(keyed, prior, "_row").where("kept").select("_row").distinct()
    return keyed.join(kept, "_row", "left_semi").select(*docs.columns)


def op8_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(spark.read.parquet(f"{sf_dir}/documents.parquet"))


def _sql() -> str:
    metrics = {"sym": "1000 * n_symbols", "dup": "1000 * n_dup_lines", "rep": "1000 * n_repeat_words", "wlen": "10 * word_chars"}
    wide = ", ".join(f"({v} // greatest(n_words, 1))::BIGINT AS {k}" for k, v in metrics.items())
    digits = lambda k: f"greatest(length(bin({k})) - {DIGITS}, 0)::INTEGER"
    failed = "(n_words < 10 OR 100 * n_repeat_words > 20 * n_words)"
    long = " UNION ALL ".join(f"SELECT lang, source, '{k}' AS metric, ({k} >> {digits(k)}) << {digits(k)} AS bucket FROM measured WHERE NOT {failed}" for k in metrics)
    levels = {0: "lang, source", 1: "lang", 2: "1"}
    out = []
    for i, keys in levels.items():
        names = keys if i < 2 else "1 AS everything"
        group = keys if i < 2 else "everything"
        cut = ", ".join(f"max(CASE WHEN metric = '{m}' THEN q1 - ({t} * (q3 - q1) + {s}) END) AS {m}_lo, max(CASE WHEN metric = '{m}' THEN q3 + {t} * (q3 - q1) + {s} END) AS {m}_hi" for m, (t, s) in FENCES.items())
        out.append(f"""c{i} AS (SELECT {names}, metric, bucket, count(*) AS n FROM long GROUP BY ALL),
r{i} AS (SELECT *, sum(n) OVER (PARTITION BY {group}, metric ORDER BY bucket) AS upto, sum(n) OVER (PARTITION BY {group}, metric) AS total FROM c{i}),
q{i} AS (SELECT {group}, metric, max(total) AS total, min(bucket) FILTER (WHERE 4 * upto >= total) AS q1, min(bucket) FILTER (WHERE 4 * upto >= 3 * total) AS q3 FROM r{i} GROUP BY {group}, metric),
f{i} AS (SELECT {group}, max(total) AS group_rows, {cut} FROM q{i} GROUP BY {group})""")
    draw = lambda own, rows, wider: f"((coalesce({rows}, 0)::DOUBLE * coalesce({own}, 0)::DOUBLE + {PRIOR} * {wider}) / (coalesce({rows}, 0)::DOUBLE + {PRIOR}))"
    pick = lambda c: draw(f"f0.{c}", "f0.group_rows", draw(f"f1.{c}", "f1.group_rows", f"coalesce(f2.{c}, 0)::DOUBLE"))
    inside = " AND ".join([f"{m} <= {pick(f'{m}_hi')}" for m in FENCES] + [f"wlen >= {pick('wlen_lo')}"])
    return f"""
WITH base AS (SELECT doc_id, lang, source, coalesce(text, '') AS text, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
lines AS (SELECT doc_id, count(*) - count(DISTINCT line) AS n_dup_lines FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM base)
  WHERE regexp_matches(line, '[^\\x20\\x09-\\x0D]') GROUP BY doc_id),
grams AS (SELECT doc_id, i, array_to_string(w[i : i + 4], ' ') AS gram FROM (SELECT doc_id, w, unnest(range(1, len(w) - 3)) AS i FROM base WHERE len(w) >= 5)),
twice AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, gram) AS n FROM grams) WHERE n >= 2),
rep AS (SELECT doc_id, count(DISTINCT i + k) AS n_repeat_words FROM twice, range(5) t(k) GROUP BY doc_id),
stats AS (SELECT doc_id, lang, source, len(w)::BIGINT AS n_words, length(array_to_string(w, ''))::BIGINT AS word_chars,
  (length(text) - length(translate(text, '{SYMBOLS}', '')))::BIGINT AS n_symbols, coalesce(n_dup_lines, 0)::BIGINT AS n_dup_lines, coalesce(n_repeat_words, 0)::BIGINT AS n_repeat_words
  FROM base LEFT JOIN lines USING (doc_id) LEFT JOIN rep USING (doc_id)),
measured AS (SELECT *, {wide} FROM stats), long AS ({long}), {", ".join(out)}
SELECT m.doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, {failed} AS base_failed, (NOT {failed} AND {inside}) AS kept
FROM measured m LEFT JOIN f0 ON m.lang IS NOT DISTINCT FROM f0.lang AND m.source IS NOT DISTINCT FROM f0.source LEFT JOIN f1 ON m.lang IS NOT DISTINCT FROM f1.lang LEFT JOIN f2 ON true
"""


SQL = {"op8_quality_rules": _sql()}
