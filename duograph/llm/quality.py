"""Quality rules as a short-circuit cascade, DataFrame functions only.

Every rule is a rejecting condition over features of the whole text.  The cascade measures, on a bounded sample, what
each rule costs and how much it rejects, and evaluates the rules in falling order of rejections per cost; one OR chain
stops at the first rule that rejects.  The order changes the cost, never the verdict.

Nulls: a null text counts as empty (no words, rejected by ``few_words``); a null id is kept as it is.  Repeated rows are
judged one by one.  An empty table gives an empty result.  Extra columns pass through ``apply`` untouched.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Collection
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from duograph.llm.common import n_words_of, text_of, words_of

#: Characters that count as symbols; fixed value of the contract.
SYMBOLS = r"[#*$%&|<>]"
HAS_WORD = r"[^\x20\x09-\x0D]"


def n_symbols(text: Column) -> Column:
    return F.regexp_count(text, F.lit(SYMBOLS)).cast("long")


def word_chars(text: Column) -> Column:
    return F.length(F.array_join(words_of(text), "")).cast("long")


def worded_lines(text: Column) -> Column:
    return F.filter(F.split(text, "\n"), lambda x: x.rlike(HAS_WORD))


def n_dup_lines(text: Column) -> Column:
    lines = worded_lines(text)
    return (F.size(lines) - F.size(F.array_distinct(lines))).cast("long")


def n_lines(text: Column) -> Column:
    return F.size(worded_lines(text)).cast("long")


def let(value: Column, body) -> Column:
    """Evaluates ``value`` once and hands it to ``body``."""
    return F.element_at(F.transform(F.array(value), body), 1)


def n_repeat_words(text: Column) -> Column:
    """Words that lie in a three-word window occurring at least twice in the text.

    Windows become 64-bit hashes.  A text whose hashes are all distinct stops there; otherwise (hash, place) pairs are
    sorted, places of equal neighbours are taken, and the windows' union is measured: n log n in the text's length.
    """

    def covered(hashes: Column) -> Column:
        pairs = F.array_sort(F.transform(hashes, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))

        def marked(s: Column) -> Column:
            same = lambda e, j: F.coalesce(F.get(s, j)["h"] == e["h"], F.lit(False))
            twice = F.filter(s, lambda e, j: same(e, j - 1) | same(e, j + 1))
            return F.sort_array(F.transform(twice, lambda e: e["i"]))

        def union(places: Column) -> Column:
            part = F.transform(places, lambda p, j: F.least(F.lit(3), F.coalesce(F.get(places, j + 1) - p, F.lit(3))))
            return F.aggregate(part, F.lit(0).cast("long"), lambda a, x: a + x)

        return let(let(pairs, marked), union)

    def windows(w: Column) -> Column:
        spots = F.slice(w, 1, F.size(w) - 2)
        return F.transform(spots, lambda x, i: F.xxhash64(x, F.get(w, i + 1), F.get(w, i + 2)))

    def of_words(w: Column) -> Column:
        return F.when(F.size(w) < 4, F.lit(0).cast("long")).otherwise(
            let(windows(w), lambda h: F.when(F.size(F.array_distinct(h)) == F.size(h), F.lit(0).cast("long")).otherwise(covered(h)))
        )

    return let(words_of(text), of_words)


FEATURES = {
    "n_words": n_words_of, "word_chars": word_chars, "n_symbols": n_symbols, "n_dup_lines": n_dup_lines,
    "n_lines": n_lines, "n_repeat_words": n_repeat_words,
}


@dataclass(frozen=True)
class Rule:
    """``reject`` builds the rejecting condition from a function that gives a feature's column; it may not be null."""

    name: str
    reject: Callable[[Callable[[str], Column]], Column]

    def over(self, text: Column, have: Collection[str] = ()) -> Column:
        """The condition; features named in ``have`` are read as columns, the others computed from the text."""
        return self.reject(lambda n: F.col(n) if n in have else FEATURES[n](text))


BASE = (
    Rule("few_words", lambda f: f("n_words") < 50),
    Rule("repeats", lambda f: 100 * f("n_repeat_words") > 50 * f("n_words")),
)
RULES = (
    *BASE,
    Rule("symbols", lambda f: 10 * f("n_symbols") > f("n_words")),
    Rule("word_length", lambda f: ~f("word_chars").between(3 * f("n_words"), 10 * f("n_words"))),
    Rule("dup_lines", lambda f: 100 * f("n_dup_lines") > 40 * f("n_lines")),
)
#: Rows that costs and rejections are estimated on.  It orders the rules and decides nothing else.
SAMPLE_ROWS = 1000


@dataclass(frozen=True)
class Measured:
    rule: Rule
    seconds: float
    rejected: float

    @property
    def worth(self) -> float:
        return self.rejected / max(self.seconds, 1e-4)


def measure(docs: DataFrame, rules: Collection[Rule] = RULES, sample_rows: int = SAMPLE_ROWS) -> list[Measured]:
    """Cost and share of rejections of each rule on the sample, best rejection per cost first; ties by name.

    The sample is a seeded draw of about ``sample_rows`` rows from all of the table, at a rate from its counted rows; its
    rows stay in the partitions they come from.
    """
    rate = min(1.0, sample_rows / max(docs.count(), 1))
    sample = docs.select(text_of().alias("text")).sample(rate, 7).cache()
    try:
        rows = max(sample.count(), 1)

        def run(condition: Column) -> tuple[float, int]:
            began = time.perf_counter()
            hits = sample.agg(F.count_if(condition)).first()[0]
            return time.perf_counter() - began, hits

        idle = min(run(F.length("text") < 0)[0] for _ in range(2))
        found = []
        for r in rules:
            tries = [run(r.over(F.col("text"))) for _ in range(2)]
            found.append(Measured(r, max(min(t for t, _ in tries) - idle, 0.0), tries[0][1] / rows))
    finally:
        sample.unpersist()
    return sorted(found, key=lambda m: (-m.worth, m.rule.name))


def rejected(order: Collection[Rule], text: Column, have: Collection[str] = ()) -> Column:
    """One OR chain: a row stops at the first rule that rejects it."""
    return reduce(lambda a, b: a | b, [r.over(text, have) for r in order], F.lit(False))


def keep(docs: DataFrame, rules: Collection[Rule] = RULES) -> DataFrame:
    """The documents that no rule rejects, all columns as they came."""
    order = [m.rule for m in measure(docs, rules)]
    return docs.where(~rejected(order, text_of()))


def report(docs: DataFrame, rules: Collection[Rule] = RULES) -> DataFrame:
    """Every row's features and verdict: doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words,
    base_failed, kept."""
    order = [m.rule for m in measure(docs, rules)]
    shown = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
    have = docs.select("doc_id", text_of().alias("text")).withColumns({n: FEATURES[n](F.col("text")) for n in shown})
    return have.select(
        "doc_id", *shown,
        rejected(BASE, F.col("text"), shown).alias("base_failed"),
        (~rejected(order, F.col("text"), shown)).alias("kept"),
    )


#: DuckDB, over a relation ``docs`` with a row number ``rid``: the features of every row.
FEATURE_SQL = r"""
toks as (select rid, list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') w,
           coalesce(text, '') t from docs),
lin as (select rid, list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) l from toks),
win as (select rid, i, w[i] || ' ' || w[i + 1] || ' ' || w[i + 2] g from (select rid, w, unnest(range(1, len(w) - 1)) i from toks)),
rep as (select rid, i from (select rid, i, count(*) over (partition by rid, g) c from win) where c > 1),
cov as (select rid, count(distinct p) n from (select rid, unnest([i, i + 1, i + 2]) p from rep) group by rid),
feat as (
  select rid, len(w)::bigint n_words, length(array_to_string(w, ''))::bigint word_chars,
         (length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')))::bigint n_symbols,
         (len(l) - len(list_distinct(l)))::bigint n_dup_lines, len(l)::bigint n_lines,
         coalesce(n, 0)::bigint n_repeat_words
  from toks join lin using (rid) left join cov using (rid)),
verdict as (
  select *, (n_words < 50 or 100 * n_repeat_words > 50 * n_words) base_failed from feat),
judged as (
  select *, not (base_failed or 10 * n_symbols > n_words or not (word_chars between 3 * n_words and 10 * n_words)
                 or 100 * n_dup_lines > 40 * n_lines) kept from verdict)
"""
ORACLE = f"""
with docs as (select row_number() over () rid, doc_id, text from documents), {FEATURE_SQL}
select doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept from docs join judged using (rid)
"""
