"""DuckDB fragments that the oracles share: sentences, shingles, stand-in collections."""

from __future__ import annotations

from ..functions.text import BLANKS, HTML_STEPS, sentence_pattern

BL = BLANKS


def sents(text: str) -> str:
    return f"list_filter(list_transform(regexp_extract_all(trim(regexp_replace({text}, '{BL}', ' ', 'g')), '{sentence_pattern()}'), lambda x: trim(x)), lambda x: x <> '' AND x <> '.')"


OV = "CASE WHEN len(s) >= 3 THEN list_transform(range(1, len(s) - 1), lambda i: array_to_string(s[i : i + 2], ' ')) ELSE [] END"
DJ = "CASE WHEN len(s) >= 3 THEN list_transform(range(1, len(s) - 1, 3), lambda i: array_to_string(s[i : i + 2], ' ')) ELSE [] END"
DJ_KEEP = "list_transform(range(1, len(s) + 1, 3), lambda i: array_to_string(s[i : i + 2], ' '))"
BLOCK = "(doc_id // 20)"
BORN = f"CASE WHEN (doc_id * 7 + {BLOCK} * 3) % 20 < 8 THEN 0 WHEN (doc_id * 7 + {BLOCK} * 3) % 20 < 12 THEN 1 WHEN (doc_id * 7 + {BLOCK} * 3) % 20 < 16 THEN 2 ELSE 3 END"
SIG = {"bag": "array_to_string(list_sort({0}), chr(1))", "sequence": "array_to_string({0}, chr(1))", "set": "array_to_string(list_sort(list_distinct({0})), chr(1))"}

#: doc: documents with sentences; el: eligible ones with both shingle lists.
DOC = f"doc AS (SELECT *, {sents('text')} AS s FROM documents)"
EL = f"{DOC}, el AS (SELECT *, {OV} AS ov, {DJ} AS dj FROM doc WHERE n_chars > 450 AND len(s) - 2 >= 3)"
#: life: first and last snapshot; snap: all documents by snapshot; es: eligible documents by snapshot.
LIFE = f"life AS (SELECT doc_id, ({BORN})::INTEGER AS born, (({BORN}) + (doc_id * 11 + {BLOCK}) % 5)::INTEGER AS dies, 'http://' || source || '.example/d/' || doc_id AS url FROM documents)"
SNAP = f"{LIFE}, snap AS (SELECT t::INTEGER AS snapshot, d.*, l.url FROM documents d JOIN life l USING (doc_id), range(4) r(t) WHERE t BETWEEN born AND dies)"
ES = f"{EL}, {LIFE}, es AS (SELECT t::INTEGER AS snapshot, d.*, l.url FROM el d JOIN life l USING (doc_id), range(4) r(t) WHERE t BETWEEN born AND dies)"
DATES = "dates AS (SELECT * FROM (VALUES (0, DATE '2002-07-01'), (1, DATE '2003-08-01'), (2, DATE '2004-01-01'), (3, DATE '2005-02-01')) v(snapshot, crawl_date))"
#: order_dates: the same of the yearly collections of orders, dated by their first order.
ORDER_DATES = "order_dates AS (SELECT year(o_orderdate)::INTEGER AS snapshot, min(o_orderdate)::DATE AS crawl_date FROM orders WHERE o_orderdate IS NOT NULL GROUP BY 1)"

_RANK = f"({BLOCK} - {BLOCK} // 5 + 1)"
_NODE = lambda r: f"(doc_id % 20 + 20 * (({r} - 1) + ({r} - 1) // 4))"
LINKS = f"""links AS (
  SELECT src, dst, 'navigational' AS kind FROM (SELECT doc_id AS src, unnest([{_NODE(f'2 * {_RANK}')}, {_NODE(f'(2 * {_RANK} + 1)')}]) AS dst FROM documents WHERE {BLOCK} % 5 <> 4) WHERE dst IN (SELECT doc_id FROM documents)
  UNION ALL SELECT doc_id, doc_id % 20, 'navigational' FROM documents WHERE {BLOCK} % 5 <> 4 AND {_RANK} > 1
  UNION ALL SELECT doc_id, doc_id % 20, 'navigational' FROM documents WHERE {BLOCK} % 5 = 4
  UNION ALL SELECT doc_id, CASE WHEN doc_id < 13 THEN (doc_id + 1) % 13 ELSE doc_id % 13 END, 'external' FROM documents WHERE doc_id < 20)"""
REACH = f"{LINKS}, walk(node, hops) AS (SELECT 0::BIGINT, 0 UNION SELECT dst, hops + 1 FROM walk JOIN links ON src = node WHERE hops < 60), reach AS (SELECT node, min(hops) AS hops FROM walk GROUP BY node)"

LOG = """log AS (SELECT event_id, ts, user_id, (props::JSON ->> '$.k')::INTEGER AS query_id, date_diff('day', DATE '2024-01-01', ts::DATE) + 1 AS day,
  ((date_diff('day', DATE '2024-01-01', ts::DATE)) // 10)::INTEGER AS log_id, ((date_diff('day', DATE '2024-01-01', ts::DATE)) // 6)::INTEGER AS slice_id FROM events)"""
QUERIES = """turns AS (SELECT text, row_number() OVER (ORDER BY conv_id, turn) - 1 AS n FROM conversations WHERE role = 'user'),
nq AS (SELECT coalesce(max((props::JSON ->> '$.k')::INTEGER), 0) + 1 AS n FROM events),
qt AS (SELECT q::INTEGER AS query_id, (list_filter(regexp_extract_all(lower(text), '[a-zà-ÿ]+'), lambda w: length(w) >= 5))[1:3] AS terms
  FROM range((SELECT n FROM nq)) r(q) JOIN turns ON n = q % (SELECT least(count(*), (SELECT n FROM nq)) FROM turns))"""


def kept(keys: str, take: int, name: str = "kept", source: str = "log") -> str:
    """The cut of a log: the `take` queries after the first six, by frequency, within the keys."""
    return f"""freq_{name} AS (SELECT {keys}, query_id, count(*) AS freq FROM {source} GROUP BY ALL),
{name} AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY {keys} ORDER BY freq DESC, query_id) AS pos FROM freq_{name}) WHERE pos > 6 AND pos <= {6 + take})"""


def answers(docs: str, scorer: str = "bm25", k: int = 10) -> str:
    """ans: query_id, doc_id, rank, score over the documents of a relation with doc_id and text."""
    gain = {
        "bm25": "ln(1 + (n - df + 0.5) / (df + 0.5)) * tf * 2.2 / (tf + 1.2 * (0.25 + 0.75 * dl / mean))",
        "tfidf": "tf * ln(n::DOUBLE / df)", "overlap": "1.0::DOUBLE",
    }[scorer]
    score = "sum({}) / any_value(norm)".format(gain) if scorer == "tfidf" else f"sum({gain})"
    return f"""tk AS (SELECT doc_id, regexp_extract_all(lower(text), '[a-zß-ÿ]+') AS toks FROM {docs}),
tot AS (SELECT count(*) AS n, avg(len(toks)) AS mean FROM tk),
tf AS (SELECT doc_id, dl, term, count(*) AS tf FROM (SELECT doc_id, len(toks) AS dl, unnest(toks) AS term FROM tk) GROUP BY ALL),
df AS (SELECT term, count(*) AS df FROM tf GROUP BY term),
norm AS (SELECT doc_id, sqrt(sum(pow(tf * ln(n::DOUBLE / df), 2))) AS norm FROM tf JOIN df USING (term), tot GROUP BY doc_id),
qw AS (SELECT DISTINCT query_id, unnest(terms) AS term FROM qt),
sc AS (SELECT query_id, doc_id, round({score}, 6) AS score FROM qw JOIN tf USING (term) JOIN df USING (term) JOIN norm USING (doc_id), tot GROUP BY query_id, doc_id),
ans AS (SELECT * FROM (SELECT query_id, doc_id, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, doc_id)::INTEGER AS rank, score FROM sc) WHERE rank <= {k})"""


def html_text(column: str) -> str:
    out = column
    for pattern, to in HTML_STEPS:
        out = f"regexp_replace({out}, '{pattern}', '{to}', 'g')"
    return f"trim(regexp_replace({out}, '{BL}', ' ', 'g'))"
