"""Secret scans: fixed patterns, and a randomness battery under false-discovery control.

The battery takes every run of 20 or more characters of the base-64 alphabets, cuts it at inner equals signs into the
longest pieces that each encoding's alphabet holds, and asks two things of every piece of 20 or more characters.  Pieces
of digits only are left out: account, order and phone numbers pass every such test.

* Is it uniform?  Chi-squared over the encoding's alphabet, Wald-Wolfowitz runs about the alphabet's middle, and lag-one
  serial correlation each give a probability under uniform draws; u is their Fisher combination.
* Could ordinary text do that?  The likelihood ratio of uniform draws against the letter frequencies of the document
  itself bounds the probability under ordinary text (a ratio of x has probability 1/x at most), so a longer run has to
  pass a proportionally sharper bar.

Both answers make one piece of evidence.  The ratio times a density g(u) has mean one under ordinary text whatever g is,
since u is uniform under uniform draws; g rises with u and is zero below ``EXTREME``, so the battery's probability counts
for or against every candidate.  The evidence of all candidates of the corpus goes through a step-up test at level ``FDR``
in every stratum of length, which holds under any dependence as evidence has mean one; the counts are a fixed number of
bins for each stratum, so nothing that reaches the driver grows with the data.

Null and empty texts have no spans; a null id is kept; repeated rows are scanned one by one; extra columns are ignored
by ``scan`` and passed through by ``redact``.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from duograph.llm.common import durable, text_of

#: Kinds in their order; the first three patterns are fixed values of the contract.
KINDS = ("assign", "access", "hex", "random")
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.A | re.I)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{24,}")
#: A keyword's first letters in any case; tells quickly that a text holds none.
HINTS = ("passw", "secret", "token", "apikey", "api_key")
RUN = re.compile(r"[A-Za-z0-9+/_=-]{20,}")
FDR = 0.01
EXTREME = 0.001
#: Alphabets from the narrowest; a piece belongs to the first that holds all of its characters.
ALPHABETS = (
    ("decimal", "0123456789"), ("hex", "0123456789abcdef"), ("hex_upper", "0123456789ABCDEF"),
    ("base32", "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"), ("base36", "0123456789abcdefghijklmnopqrstuvwxyz"),
    ("base36_upper", "0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZ"), ("base62", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"),
    ("base64", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/"),
    ("base64url", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789-_"),
)
_PLACES = [(n, {c: i for i, c in enumerate(a)}, re.compile(f"[{re.escape(a)}]{{20,}}")) for n, a in ALPHABETS]
#: Bins of log10 of the evidence, and strata of length by powers of two from 16 on.
BINS, STRATA = 40, 8


def patterns(text: str) -> list[tuple[int, int, int]]:
    """(start, end, kind number) of the fixed patterns; code points, end exclusive."""
    found = []
    low = text.lower()
    if any(h in low for h in HINTS):
        found += [(m.start(), m.end(), 0) for m in ASSIGN.finditer(text) if len(m[2]) >= 6]
    if "AKIA" in text:
        found += [(m.start(), m.end(), 1) for m in ACCESS.finditer(text) if m.end() - m.start() >= 20]
    return found


def upper_normal(z: float) -> float:
    return math.erfc(abs(z) / math.sqrt(2))


def chi_tail(x: float, freedom: int) -> float:
    """Upper tail of chi-squared by the cube-root normal approximation."""
    if freedom <= 0:
        return 1.0
    v = 2 / (9 * freedom)
    return 0.5 * math.erfc(((x / freedom) ** (1 / 3) - (1 - v)) / math.sqrt(2 * v))


def battery(places: list[int], size: int) -> float:
    """Fisher's combination of the three tests; two-sided, so too even a spread is extreme as well."""
    n = len(places)
    counts = Counter(places)
    # characters are pooled in cells so that each expects three at least
    cells = max(2, min(size, n // 3))
    pooled = [0] * cells
    for p, c in counts.items():
        pooled[p * cells // size] += c
    widths = [0] * cells
    for p in range(size):
        widths[p * cells // size] += 1
    chi = sum((o - n * w / size) ** 2 / (n * w / size) for o, w in zip(pooled, widths))
    tail = chi_tail(chi, cells - 1)
    uniform = min(1.0, 2 * min(tail, 1 - tail))
    side = [p >= size / 2 for p in places]
    ups = sum(side)
    downs = n - ups
    if ups and downs:
        mean = 2 * ups * downs / n + 1
        spread = (mean - 1) * (mean - 2) / (n - 1)
        runs = 1 + sum(a != b for a, b in zip(side, side[1:]))
        ran = upper_normal((runs - mean) / math.sqrt(spread)) if spread > 0 else 1.0
    else:
        ran = 2.0 ** (1 - n)
    mid = sum(places) / n
    power = sum((p - mid) ** 2 for p in places)
    serial = sum((a - mid) * (b - mid) for a, b in zip(places, places[1:])) / power if power else 1.0
    linked = upper_normal(serial * math.sqrt(n))
    stat = -2 * sum(math.log(max(p, 1e-300)) for p in (uniform, ran, linked))
    half = stat / 2
    return math.exp(-half) * (1 + half + half * half / 2)


def leaning(u: float) -> float:
    """log10 of g(u): a density over the battery's probability, in proportion to it from EXTREME on."""
    return math.log10(2 * u / (1 - EXTREME**2)) if u >= EXTREME else -math.inf


def surprise(run: str, size: int, letters: Counter, total: int) -> float:
    """-log10 of the bound on the run's probability as ordinary text: each character at the frequency it has elsewhere
    in the document, with one added for each character of the alphabet."""
    own = Counter(run)
    rest = total - len(run) + 64
    return -sum(c * (math.log10(size) + math.log10((letters[ch] - c + 1) / rest)) for ch, c in own.items())


def candidates(text: str) -> tuple[list[tuple[int, int, int]], list[tuple[int, int, int, int]]]:
    """Hex spans, and (start, end, stratum, bin of the evidence) of all runs tested."""
    hexes, runs, letters, total = [], [], None, 0
    for m in RUN.finditer(text):
        s, e = m.span()
        run = m[0]
        for x in HEX.finditer(run):
            hexes.append((s + x.start(), s + x.end(), 2))
        bare, had = len(run.rstrip("=")), set()
        for name, place, piece in _PLACES:
            for x in piece.finditer(run):
                if x.span() in had:
                    continue
                had.add(x.span())
                if name == "decimal":
                    continue
                if letters is None:
                    letters = Counter(text)
                    total = len(text)
                weight = leaning(battery([place[c] for c in x[0]], len(place)))
                seen = min(float(BINS), max(0.0, surprise(x[0], len(place), letters, total) + weight))
                # padding belongs to the last piece
                end = e if x.end() == bare else s + x.end()
                runs.append((s + x.start(), end, min(STRATA - 1, len(x[0]).bit_length() - 5), int(seen)))
    return hexes, runs


def scan_text(text: str) -> tuple[list[tuple[int, int, int]], list[tuple[int, int, int, int]]]:
    hexes, runs = candidates(text)
    base = sorted(patterns(text) + hexes, key=lambda x: (x[0], x[2]))
    return base, runs


SPAN = "array<struct<s:int,e:int,k:int>>"
SCANNED = f"doc_id long, base {SPAN}, runs array<struct<s:int,e:int,stratum:int,bin:int>>"


def scanned(docs: DataFrame) -> DataFrame:
    """doc_id, base spans and candidate runs for every row; the text doesn't leave its task."""
    kinds = pa.struct([("s", pa.int32()), ("e", pa.int32()), ("k", pa.int32())])
    other = pa.struct([("s", pa.int32()), ("e", pa.int32()), ("stratum", pa.int32()), ("bin", pa.int32())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            base, runs = [], []
            for t in b.column(1):
                x, y = scan_text(t.as_py())
                base.append([{"s": s, "e": e, "k": k} for s, e, k in x])
                runs.append([{"s": s, "e": e, "stratum": g, "bin": n} for s, e, g, n in y])
            yield pa.record_batch([b.column(0), pa.array(base, pa.list_(kinds)), pa.array(runs, pa.list_(other))], ["doc_id", "base", "runs"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_of().alias("text")).mapInArrow(run, SCANNED)


def thresholds(found: DataFrame, level: float = FDR) -> list[int]:
    """Least bin that counts as a discovery in each stratum (BINS + 1: none): the step-up test on binned evidence."""
    counts = found.select(F.explode("runs").alias("r")).groupBy("r.stratum", "r.bin").agg(F.count("*").alias("n")).collect()
    out = []
    for stratum in range(STRATA):
        have = {x["bin"]: x["n"] for x in counts if x["stratum"] == stratum}
        all_, above, best = sum(have.values()), 0, BINS + 1
        for b in range(BINS, 0, -1):
            above += have.get(b, 0)
            if above and 10.0**-b * all_ <= level * above:
                best = b
        out.append(best)
    return out


def spans(base: Column, runs: Column, least: list[int]) -> Column:
    """Base spans, and the discoveries that overlap none of them and lie in no longer discovery, by start, then kind."""
    bar = F.array(*[F.lit(x) for x in least])
    fresh = F.filter(
        runs,
        lambda r: (r["bin"] >= F.element_at(bar, r["stratum"] + 1)) & ~F.exists(base, lambda x: (x["s"] < r["e"]) & (r["s"] < x["e"])),
    )
    whole = F.filter(fresh, lambda r: ~F.exists(fresh, lambda x: (x["s"] <= r["s"]) & (r["e"] <= x["e"]) & (x["e"] - x["s"] > r["e"] - r["s"])))
    more = F.transform(whole, lambda r: F.struct(r["s"].alias("s"), r["e"].alias("e"), F.lit(3).alias("k")))
    return F.transform(
        F.array_sort(F.transform(F.concat(base, more), lambda x: F.struct(x["s"].alias("s"), x["k"].alias("k"), x["e"].alias("e")))),
        lambda x: F.struct(x["s"].alias("s"), x["e"].alias("e"), x["k"].alias("k")),
    )


def rendered(found: Column) -> Column:
    names = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(found, lambda x: F.concat_ws(":", F.element_at(names, x["k"] + 1), x["s"], x["e"])), ",")


def scan(docs: DataFrame) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans, n_random for every row."""
    found = durable(scanned(docs))
    count = lambda k: F.size(F.filter("base", lambda x: x["k"] == k)).cast("long")
    every = spans(F.col("base"), F.col("runs"), thresholds(found))
    return found.withColumn("every", every).select(
        "doc_id", count(0).alias("n_assign"), count(1).alias("n_access"), count(2).alias("n_hex"),
        F.sha2(rendered(F.col("base")), 256).alias("base_sha256"), rendered(F.col("every")).alias("spans"),
        F.size(F.filter("every", lambda x: x["k"] == 3)).cast("long").alias("n_random"),
    )


def mask(text: str, found: list[tuple[int, int, int]], sign: str = "[secret]") -> str:
    """The text with every union of spans replaced by the sign."""
    out, at = [], 0
    for s, e, _ in sorted(found):
        if e <= at:
            continue
        if s >= at:
            out += [text[at:s], sign]
        at = e
    return "".join(out) + text[at:]


def redact(docs: DataFrame) -> DataFrame:
    """All documents with their secrets masked; all columns as they came.  The thresholds come from a first pass that
    keeps no text; the second pass scans again beside the text, which is cheaper than joining texts to spans."""
    least = thresholds(durable(scanned(docs)))

    def clean(texts: Iterator[pa.Array]) -> Iterator[pa.Array]:
        for col in texts:
            out = []
            for t in col:
                x = t.as_py()
                if x:
                    base, runs = scan_text(x)
                    hit = base + [(s, e, 3) for s, e, g, b in runs if b >= least[g] and not any(p < e and s < q for p, q, _ in base)]
                    x = mask(x, hit) if hit else x
                out.append(x)
            yield pa.array(out, pa.string())

    return docs.withColumn("text", F.arrow_udf(clean, "string")(F.col("text")))
