"""Secrets by patterns and by character Markov models, in SQL functions alone.

Three patterns give the base spans. Beyond them, every run of 16 or more of the
characters that keys are made of is scored by two first-order Markov models over
characters: one of random strings, one of ordinary identifiers.
The score is the mean log-likelihood ratio of its transitions; a run counts if
it reaches `margin`, mixes letters with digits, and overlaps no
base span. The models are trained from labelled samples in the table itself: the
values of base matches are random strings, with one drawn from the base64
alphabet for each sampled row, as a table may hold keys of few kinds; words are
ordinary ones. A transition is smoothed by the frequency of its second character.

Places are code points, ends exclusive. A run of the pattern that fails its
length is dropped after matching, so nothing is found inside it.

Defined results: null texts count as empty and have no span; a table without
base matches or words has models of equal rates only, which find nothing;
rows are independent, so repeated rows repeat; other columns pass through
`masked` and are ignored by `scan`.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import common

#: Patterns of the base spans, in the order of their kinds (fixed values).
ASSIGN = r"""(?i)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{16,}"
HEX = r"[0-9a-f]{24,}"
RUN = r"[A-Za-z0-9+/_=-]{16,}"
KINDS = ("assign", "access", "hex", "markov")
#: The characters of runs, by place in the table of transitions; any other is the last.
ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_=-"
SIZE = len(ALPHABET) + 1


_SPAN = "array<struct<start:int,kind:int,end:int>>"
#: Spans that are summed, and spans and code points that are looked through, at a time.
CHUNK, BLOCK, PIECE = 256, 64, 1 << 14


def _parts(items: str, size: int) -> Column:
    """An array column cut into arrays of at most `size`; null if it is empty."""
    places = F.sequence(F.lit(0), F.floor((F.size(items) - 1) / size).cast("int"))
    return F.when(F.size(items) > 0, F.transform(places, lambda i: F.slice(items, i * size + 1, size)))


def _walked(step: Column, kind: int) -> Column:
    """Spans of (gap, len) structs, and the place after the last one."""
    start = F.struct(F.lit(0).alias("at"), F.array().cast(_SPAN).alias("out"))
    add = lambda a, x: F.struct((a["at"] + x["gap"] + x["len"]).alias("at"), F.concat(a["out"], F.array(F.struct((a["at"] + x["gap"]).alias("start"), F.lit(kind).alias("kind"), (a["at"] + x["gap"] + x["len"]).alias("end")))).alias("out"))
    return F.aggregate(step, start, add)


def _with_matches(df: DataFrame, name: str, pattern: str, kind: int) -> DataFrame:
    """`df` with array<struct<start, kind, end>> of the pattern's matches in `_text`,
    left to right; null without any.

    Matches and the texts between them alternate, so places are running sums of
    their lengths: within chunks first, then over the chunks. Each step is a
    column that the next one uses more than once, so it is computed once.
    """
    whole = F.regexp_extract_all("_text", F.lit(pattern), F.lit(0))
    between = F.split("_text", pattern, -1)
    step = F.zip_with(F.slice(between, F.lit(1), F.size(between) - 1), whole, lambda gap, m: F.struct(F.char_length(gap).alias("gap"), F.char_length(m).alias("len")))
    df = df.withColumn("_step", F.when(F.regexp_like("_text", F.lit(pattern)), step))
    df = df.withColumn("_chunks", F.transform(_parts("_step", CHUNK), lambda c: _walked(c, kind)))
    before = F.aggregate("_chunks", F.array(F.lit(0)), lambda a, c: F.concat(a, F.array(F.element_at(a, -1) + c["at"])))
    moved = F.zip_with("_chunks", F.slice(before, F.lit(1), F.size("_chunks")), lambda c, at: F.transform(c["out"], lambda s: F.struct((s["start"] + at).alias("start"), s["kind"].alias("kind"), (s["end"] + at).alias("end"))))
    return df.withColumn(name, F.when(F.col("_chunks").isNotNull(), F.flatten(moved))).drop("_step", "_chunks")


def _none() -> Column:
    return F.array().cast(_SPAN)


def with_base_spans(df: DataFrame, name: str = "_base") -> DataFrame:
    """`df` with the base spans of `_text`, sorted."""
    df = _with_matches(df, "_assign", ASSIGN, 0)
    values = F.regexp_extract_all("_text", F.lit(ASSIGN), F.lit(2))
    long = F.zip_with("_assign", values, lambda s, g: F.struct(s.alias("s"), (F.char_length(g) >= 6).alias("ok")))
    df = df.withColumn("_assign", F.when(F.col("_assign").isNotNull(), F.transform(F.filter(long, lambda x: x["ok"]), lambda x: x["s"])))
    df = _with_matches(_with_matches(df, "_access", ACCESS, 1), "_hex", HEX, 2)
    every = F.concat(*(F.coalesce(c, _none()) for c in ("_assign", "_access", "_hex")))
    return df.withColumn(name, F.array_sort(every)).drop("_assign", "_access", "_hex")


def _transitions(run: Column) -> Column:
    """array<int>: one number for each neighbouring pair of characters."""
    code = lambda c: F.when(F.instr(F.lit(ALPHABET), c) > 0, F.instr(F.lit(ALPHABET), c) - 1).otherwise(SIZE - 1)
    letters = F.split(run, "")
    return F.zip_with(F.slice(letters, F.lit(1), F.size(letters) - 1), F.slice(letters, F.lit(2), F.size(letters) - 1), lambda a, b: code(a) * SIZE + code(b))


def _drawn(text: Column) -> Column:
    """A random string of the base64 alphabet for each sampled row, from its digest."""
    return F.rtrim(F.base64(F.unhex(F.sha2(text, 256))), F.lit("="))


def train(docs: DataFrame, fit_rows: int = 20_000, lean: float = 8.0) -> list[float]:
    """Log-likelihood ratios of all transitions, random over ordinary.

    fit_rows bounds the sample of rows (picked by the hash of the text) that the
    models are fitted on; what comes to the driver is one row for each transition.
    """
    text = docs.select(F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    some = common.sampled(text, "text", text.count(), fit_rows)
    random = F.concat(F.filter(F.regexp_extract_all("text", F.lit(ASSIGN), F.lit(2)), lambda v: (F.char_length(v) >= 16) & F.regexp_like(v, F.lit("[0-9]"))), F.regexp_extract_all("text", F.lit(ACCESS), F.lit(0)), F.regexp_extract_all("text", F.lit(HEX), F.lit(0)), F.array(_drawn(F.col("text"))))
    plain = F.regexp_extract_all("text", F.lit(r"(?<![A-Za-z0-9+/_=.-])[A-Za-z][A-Za-z_-]{5,}(?![A-Za-z0-9+/_=])"), F.lit(0))
    samples = some.select(F.explode(F.concat(F.transform(random, lambda v: F.struct(v.alias("run"), F.lit(1).alias("label"))), F.transform(plain, lambda v: F.struct(v.alias("run"), F.lit(0).alias("label"))))).alias("x")).select("x.run", "x.label")
    distinct = samples.groupBy("run", "label").count()
    pairs = distinct.select("label", F.explode(_transitions(F.col("run"))).alias("pair")).groupBy("pair").agg(F.sum("label").alias("random"), F.sum(1 - F.col("label")).alias("plain"))
    counts = {r.pair: (r.random, r.plain) for r in pairs.collect()}
    tables = []
    for k in (0, 1):
        c = [[counts.get(a * SIZE + b, (0, 0))[k] for b in range(SIZE)] for a in range(SIZE)]
        total = sum(map(sum, c))
        # a transition leans on how common its second character is in its kind of string
        one = [(sum(row[b] for row in c) + 0.5) / (total + 0.5 * SIZE) for b in range(SIZE)]
        tables.append([[(c[a][b] + lean * one[b]) / (sum(c[a]) + lean) for b in range(SIZE)] for a in range(SIZE)])
    return [math.log(tables[0][a][b]) - math.log(tables[1][a][b]) for a in range(SIZE) for b in range(SIZE)]


def _score(run: Column, weights: Column) -> Column:
    """(sum, n) of a run's log-likelihood ratios."""
    start = F.struct(F.lit(0.0).alias("sum"), F.lit(0).alias("n"))
    return F.aggregate(_transitions(run), start, lambda a, p: F.struct((a["sum"] + F.element_at(weights, p + 1)).alias("sum"), (a["n"] + 1).alias("n")), lambda a: a["sum"] / a["n"])


def with_spans(docs: DataFrame, weights: list[float], margin: float = 2.5, name: str = "spans") -> DataFrame:
    """`docs` with an array of (start, kind, end) structs: base spans, and the runs
    that the models add, in order."""
    columns = [c for c in docs.columns if c != name]
    # held as one constant array
    table = F.array(*[F.lit(float(w)) for w in weights])
    df = with_base_spans(docs.withColumn("_text", F.coalesce(F.col("text").cast("string"), F.lit(""))))
    df = _with_matches(df, "_runs", RUN, 3)
    mixed = lambda r: F.regexp_like(r, F.lit("[0-9]")) & F.regexp_like(r, F.lit("[A-Za-z]"))
    likely = lambda r: F.when(mixed(r), _score(r, table) >= F.lit(margin)).otherwise(F.lit(False))
    tried = F.zip_with("_runs", F.regexp_extract_all("_text", F.lit(RUN), F.lit(0)), lambda s, r: F.struct(s.alias("s"), likely(r).alias("ok")))
    df = df.withColumn("_found", F.when(F.col("_runs").isNotNull(), F.transform(F.filter(tried, lambda x: x["ok"]), lambda x: x["s"])))
    # blocks of base spans are asked first, by where they begin and end
    block = lambda b: F.struct(F.get(b, F.lit(0))["start"].alias("start"), F.array_max(F.transform(b, lambda s: s["end"])).alias("end"), b.alias("spans"))
    df = df.withColumn("_blocks", F.coalesce(F.transform(_parts("_base", BLOCK), block), F.array().cast(f"array<struct<start:int,end:int,spans:{_SPAN}>>")))
    overlap = lambda a, b: (a["start"] < b["end"]) & (a["end"] > b["start"])
    free = F.filter("_found", lambda m: ~F.exists("_blocks", lambda b: overlap(m, b) & F.exists(b["spans"], lambda s: overlap(m, s))))
    free = F.when(F.size("_blocks") > 0, free).otherwise(F.col("_found"))
    return df.withColumn(name, F.when(F.size("_found") > 0, F.array_sort(F.concat("_base", free))).otherwise(F.col("_base"))).select(*columns, name)


def _listed(spans: Column) -> Column:
    names = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.element_at(names, s["kind"] + 1), s["start"].cast("string"), s["end"].cast("string"))), ",")


def scan(docs: DataFrame, weights: list[float], margin: float = 2.5) -> DataFrame:
    """(doc_id, n_assign, n_access, n_hex, base_sha256, spans, n_markov)."""
    found = with_spans(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), weights, margin).select("doc_id", "spans")
    of = lambda k: F.size(F.filter("spans", lambda s: s["kind"] == k)).cast("long")
    base = F.filter("spans", lambda s: s["kind"] < 3)
    return found.select("doc_id", of(0).alias("n_assign"), of(1).alias("n_access"), of(2).alias("n_hex"), F.sha2(_listed(base), 256).alias("base_sha256"), _listed(F.col("spans")).alias("spans"), of(3).alias("n_markov"))


def masked(docs: DataFrame, weights: list[float], margin: float = 2.5, mask: str = "[SECRET]") -> DataFrame:
    """`docs` with each span, or union of spans that meet, replaced by the mask."""
    columns = docs.columns
    held = with_spans(docs, weights, margin, "__spans")
    firsts = F.transform(F.sequence(F.lit(0), F.floor((F.char_length("text") - 1) / PIECE).cast("int")), lambda i: i * PIECE)

    def piece(first: Column) -> Column:
        mine = F.filter("__spans", lambda s: (s["start"] < first + PIECE) & (s["end"] > first))
        return F.struct(first.alias("first"), F.substring(F.col("text"), first + 1, F.lit(PIECE)).alias("part"), mine.alias("mine"))

    def rebuilt(p: Column) -> Column:
        # a span that began before this piece masks from its beginning, without a mask of its own
        cut = lambda a, b: F.substring(p["part"], a - p["first"] + 1, F.greatest(b - a, F.lit(0)))
        step = lambda a, s: F.when(s["start"] >= a["at"], F.struct(s["end"].alias("at"), F.concat(a["out"], cut(a["at"], s["start"]), F.lit(mask)).alias("out"))).otherwise(F.struct(F.greatest(a["at"], s["end"]).alias("at"), a["out"].alias("out")))
        return F.aggregate(p["mine"], F.struct(p["first"].alias("at"), F.lit("").alias("out")), step, lambda a: F.concat(a["out"], cut(a["at"], p["first"] + PIECE)))

    held = held.withColumn("__pieces", F.when(F.size("__spans") > 0, F.transform(firsts, piece)))
    whole = F.when(F.col("__pieces").isNotNull(), F.array_join(F.transform("__pieces", rebuilt), "")).otherwise(F.col("text"))
    return held.withColumn("text", whole).select(*columns)
