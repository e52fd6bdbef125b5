"""Repeated lines and passages: normalise units, group digests globally, keep the earliest occurrence, cut out the rest.

A unit is a sentence, or what a line has of one (or a whole line, or a paragraph, by another pattern).  Units that agree
after lowering, trimming and joining their words by one space have one digest.  The occurrence with the smallest document
id, then the smallest place, is the first and always stays.  Later ones are repeats; as short sentences repeat by
chance, repeats go where neighbours that are all repeats have ``RUN_WORDS`` words or more together.  Such a run goes
whole, with the white space inside it and, if it takes up whole lines, the line break after it; its offsets in the
original text are kept.  So a passage is found however it is wrapped, and wherever in a line it starts.

A digest's first occurrence is a grouped minimum with partial aggregation, and the firsts of digests that many rows have
are broadcast, so a line that a third of all documents hold never meets in one task.

Null and empty texts have no units; null ids rank last.  Repeated rows (one id, one text) count as one
document and all keep what the first keeps.  Extra columns pass through.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from duograph.llm.common import WORD, durable, join_keyed, text_of, words_of

#: Patterns whose matches make up the whole text; pieces without a word are no units.
SENTENCE = r"[^.!?\n]+[.!?]*|[.!?]+|\n"
LINE = r"[^\n]+|\n"
PARAGRAPH = r"(?:[^\n]+\n?)+|\n"
RUN_WORDS = 30
WORDS = re.compile(WORD)


def pieces(text: Column, pattern: str) -> Column:
    return F.regexp_extract_all(text, F.lit(pattern), F.lit(0))


def units(docs: DataFrame, pattern: str = SENTENCE) -> DataFrame:
    """doc_id, row_key, place, words, digest of every unit; docs has a row_key."""
    found = docs.select("doc_id", "row_key", F.posexplode(pieces(text_of(), pattern)).alias("place", "piece"))
    norm = F.array_join(words_of(F.lower("piece")), " ")
    return (
        found.withColumn("norm", norm).where("norm <> ''")
        .select(
            "doc_id", "row_key", "place", (F.length("norm") - F.length(F.replace("norm", F.lit(" "), F.lit(""))) + 1).alias("words"),
            F.unhex(F.md5("norm")).alias("digest"),
        )
    )


def repeats(found: DataFrame) -> DataFrame:
    """doc_id, row_key, places (with words) of the units that repeat an earlier one, in order."""
    order = F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "row_key", "place")
    first = durable(found.groupBy("digest").agg(F.min(order).alias("first"), F.count("*").alias("n")).where("n > 1"))
    again = join_keyed(found, first, "digest", found.count()).where(order > F.col("first"))
    return again.groupBy("doc_id", "row_key").agg(F.sort_array(F.collect_list(F.struct("place", "words"))).alias("places"))


def long_enough(places: Column, run_words: int) -> Column:
    """Can any run have so many words?  Spares the texts of documents with a few short repeats."""
    return F.aggregate(places, F.lit(0), lambda a, x: a + x["words"]) >= run_words


def cut(text: str, pattern: str, places: list[int], run_words: int) -> tuple[str, list[tuple[int, int]], int]:
    """The text without the long runs of these places, their spans in the original (code points, end exclusive), and the
    number of units in them."""
    later, spans, removed = set(places), [], 0
    parts = re.findall(pattern, text)
    at, run = 0, None  # run: start, end, words, units, starts a line, ends a line
    before = "\n"

    def close():
        nonlocal removed
        if run and run[2] >= run_words:
            spans.append((run[0], run[1] + 1 if run[4] and run[5] else run[1]))
            removed += run[3]

    for i, x in enumerate(parts):
        n = len(WORDS.findall(x))
        if i in later:
            run = run or [at, at, 0, 0, before == "\n", False]
            run[1], run[2], run[3] = at + len(x), run[2] + n, run[3] + 1
            run[5] = i + 1 < len(parts) and parts[i + 1] == "\n"
        elif n:
            close()
            run = None
        at += len(x)
        before = x
    close()
    kept, end = [], 0
    for s, e in spans:
        kept.append(text[end:s])
        end = e
    return "".join(kept) + text[end:], spans, removed


def deduplicate(docs: DataFrame, pattern: str = SENTENCE, run_words: int = RUN_WORDS) -> DataFrame:
    """All columns as they came, text without repeated runs, and n_removed (units), removed_chars, removed (start:end,...)."""
    columns = docs.columns
    own = docs.withColumn("row_key", F.xxhash64(text_of()))
    gone = repeats(durable(units(own, pattern))).where(long_enough(F.col("places"), run_words))
    gone = gone.select(F.col("doc_id").alias("_d"), F.col("row_key").alias("_r"), F.col("places.place").alias("places"))
    met = own.join(gone, F.col("doc_id").eqNullSafe(F.col("_d")) & (F.col("row_key") == F.col("_r")), "left")

    result = pa.struct([("text", pa.string()), ("n", pa.int64()), ("chars", pa.int64()), ("spans", pa.string())])

    def run(cols: Iterator[tuple[pa.Array, pa.Array]]) -> Iterator[pa.Array]:
        for texts, places in cols:
            out = []
            for t, p in zip(texts.to_pylist(), places.to_pylist()):
                if not p:
                    out.append({"text": t, "n": 0, "chars": 0, "spans": ""})
                    continue
                kept, spans, n = cut(t or "", pattern, p, run_words)
                out.append({"text": kept, "n": n, "chars": sum(e - s for s, e in spans), "spans": ",".join(f"{s}:{e}" for s, e in spans)})
            yield pa.array(out, result)

    done = met.withColumn("_x", F.arrow_udf(run, "text string, n long, chars long, spans string")("text", "places"))
    return done.select(
        *[F.col("_x.text").alias("text") if c == "text" else F.col(c) for c in columns],
        F.col("_x.n").alias("n_removed"), F.col("_x.chars").alias("removed_chars"), F.col("_x.spans").alias("removed"),
    )


ORACLE = r"""
with t as (select doc_id, regexp_extract_all(coalesce(text, ''), '[^.!?\n]+[.!?]*|[.!?]+|\n') a from documents),
l as (select doc_id, generate_subscripts(a, 1) i, unnest(a) u from t),
n as (select *, list_filter(regexp_split_to_array(lower(u), '[\x20\x09-\x0D]+'), lambda x: x <> '') w,
        sum(length(u)) over (partition by doc_id order by i) - length(u) s,
        coalesce(lag(u) over (partition by doc_id order by i), chr(10)) before, coalesce(lead(u) over (partition by doc_id order by i), '') after from l),
k as (select *, len(w) > 0 worded, len(w) > 0 and row_number() over (partition by array_to_string(w, ' ') order by doc_id, i) > 1 again from n),
r as (select *, sum(case when worded and not again then 1 else 0 end) over (partition by doc_id order by i) run from k),
runs as (select doc_id, run, min(i) lo, max(i) hi, arg_min(before, i) = chr(10) and arg_max(after, i) = chr(10) lines, count(*) units,
           min(s)::bigint s, max(s + length(u))::bigint e
         from r where again group by doc_id, run having sum(len(w)) >= 30),
cut as (select *, case when lines then e + 1 else e end stop, case when lines then hi + 1 else hi end last from runs),
whole as (select doc_id, sum(units)::bigint n, sum(stop - s)::bigint chars, string_agg(s || ':' || stop, ',' order by s) spans from cut group by doc_id),
kept as (select r.doc_id, string_agg(u, '' order by i) x from r left join cut c on c.doc_id = r.doc_id and i between c.lo and c.last where c.doc_id is null group by r.doc_id)
select d.doc_id, case when n is null then text else coalesce(x, '') end as text, coalesce(n, 0)::bigint n_removed,
       coalesce(chars, 0)::bigint removed_chars, coalesce(spans, '') removed
from documents d left join whole using (doc_id) left join kept using (doc_id)
"""
