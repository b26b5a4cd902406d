"""Language of whole texts from bit-sliced Bloom filters of character n-grams.

All languages share one table of slots; a slot is a word with one bit for each
language. An n-gram belongs to a language in whose documents it is about as
common as anywhere (`share` of the highest document rate). Asking for an n-gram
ANDs the slots of its hashes, which gives the mask of every language at once.
The masks' bits are counted for each language, and what a filter of that fill
would answer by chance is taken off:

    (hits - grams * fill**hashes) / (1 - fill**hashes)

The largest corrected count decides; the score is its part of their sum.

Defined results: null texts and texts without letters are `und` with score 0;
letters of which no n-gram is known give the commonest learned language with
score 0; with nothing to learn from, all are `und`. Rows without language are
not learned from. An added column replaces one of the same name; other columns
pass through or are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common

_MULTIPLIER = np.uint64(0x9E3779B97F4A7C15)
_letters: list[np.ndarray] = []


def _letter_table() -> np.ndarray:
    """Each code point as itself if it is a letter or mark, else as a blank."""
    if not _letters:
        import unicodedata

        out = np.full(0x110000, 32, np.uint32)
        for start, stop in ((0, 0x3400), (0x3400, 0x20000), (0x20000, 0x40000)):
            out[start:stop] = [c if unicodedata.category(chr(c))[0] in "LM" else 32 for c in range(start, stop)]
        _letters.append(out)
    return _letters[0]


def gram_hashes(texts: list[str], sizes: tuple[int, ...] = (3, 4)) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(hash of each n-gram, index of its text, whether each text has letters).

    Texts are lower-cased; runs of other characters are one blank; an n-gram has
    blanks only at its ends.
    """
    common.own_memory("langid", lambda: None)
    low = [t.lower() for t in texts]
    lengths = np.array([len(t) for t in low], np.int64) + 1
    codes = np.frombuffer((" ".join(low) + " ").encode("utf-32-le", "surrogatepass"), np.uint32)
    codes = _letter_table()[codes]
    owner = np.repeat(np.arange(len(texts), dtype=np.int32), lengths)
    keep = codes != 32
    keep[1:] |= codes[:-1] != 32
    has = np.bincount(owner[codes != 32], minlength=len(texts)) > 0
    codes, owner = np.concatenate([[32], codes[keep]]).astype(np.uint64), np.concatenate([[0], owner[keep]])
    blank = codes == 32
    hashes, owners = [], []
    for n in sizes:
        if len(codes) < n:
            continue
        last = len(codes) - n + 1
        ok = ~blank[1 : 1 + last] if n > 2 else np.ones(last, bool)
        for k in range(2, n - 1):
            ok &= ~blank[k : k + last]
        at = np.flatnonzero(ok)
        h = np.full(len(at), n, np.uint64)
        for k in range(n):
            h = (h ^ codes[at + k]) * _MULTIPLIER
            h ^= h >> np.uint64(29)
        hashes.append(h)
        owners.append(owner[at + 1])
    if not hashes:
        return np.zeros(0, np.uint64), np.zeros(0, np.int32), has
    return np.concatenate(hashes), np.concatenate(owners), has


@dataclass
class Filters:
    """The shared table and what is known about each language's slice of it."""

    languages: list[str]
    table: np.ndarray
    hashes: int
    sizes: tuple[int, ...]
    chance: np.ndarray

    @classmethod
    def build(cls, grams: np.ndarray, masks: np.ndarray, languages: list[str], bits: int = 21, hashes: int = 2, sizes: tuple[int, ...] = (3, 4)) -> Filters:
        if len(languages) > 64:
            raise ValueError("a slot has 64 bits; use a second table beyond 64 languages")
        kind = np.uint8 if len(languages) <= 8 else np.uint16 if len(languages) <= 16 else np.uint32 if len(languages) <= 32 else np.uint64
        table = np.zeros(1 << bits, kind)
        for k in range(hashes):
            np.bitwise_or.at(table, cls._slot(grams, k, bits), masks.astype(kind))
        fill = np.array([(table >> kind(i) & kind(1)).mean(dtype=np.float64) for i in range(len(languages))])
        return cls(languages, table, hashes, sizes, fill**hashes)

    @staticmethod
    def _slot(grams: np.ndarray, k: int, bits: int) -> np.ndarray:
        return (grams >> np.uint64(k * 21) & np.uint64((1 << bits) - 1)).astype(np.int64)

    def masks(self, grams: np.ndarray) -> np.ndarray:
        bits = int(len(self.table)).bit_length() - 1
        out = self.table[self._slot(grams, 0, bits)]
        for k in range(1, self.hashes):
            out &= self.table[self._slot(grams, k, bits)]
        return out

    def predict(self, texts: list[str]) -> tuple[list[str], np.ndarray]:
        grams, owner, has = gram_hashes(texts, self.sizes)
        n, many = len(texts), len(self.languages)
        if not many:
            return ["und"] * n, np.zeros(n)
        masks = self.masks(grams)
        total = np.bincount(owner, minlength=n).astype(np.float64)
        if many <= 8:
            by_mask = np.bincount(owner.astype(np.int64) * 256 + masks, minlength=n * 256).reshape(n, 256)
            of = (np.arange(256)[:, None] >> np.arange(many) & 1).astype(np.float64)
            hits = by_mask @ of
        else:
            hits = np.stack([np.bincount(owner, weights=masks >> masks.dtype.type(i) & masks.dtype.type(1), minlength=n) for i in range(many)], axis=1)
        right = np.maximum(0, (hits - total[:, None] * self.chance) / np.maximum(1e-9, 1 - self.chance))
        best, whole = right.argmax(axis=1), right.sum(axis=1)
        score = np.divide(right[np.arange(n), best], whole, out=np.zeros(n), where=whole > 0)
        score[~has] = 0
        return [self.languages[b] if h else "und" for b, h in zip(best, has, strict=True)], score


def fit(docs: DataFrame, fit_rows: int = 20_000, share: float = 0.5, least_docs: int = 2, most_grams: int = 300_000, sizes: tuple[int, ...] = (3, 4)) -> Filters:
    """Filters from rows with a language.

    fit_rows bounds the sample of labelled rows (picked by the hash of doc_id),
    most_grams the n-grams kept (the commonest ones); the table has a fixed size.
    """
    common.ship(docs.sparkSession)
    known = docs.where("lang IS NOT NULL AND text IS NOT NULL").select("doc_id", "lang", "text")
    per_lang = {r.lang: r["count"] for r in known.groupBy("lang").count().orderBy(F.desc("count"), "lang").limit(64).collect()}
    languages = list(per_lang)
    rows = common.sampled(known.where(F.col("lang").isin(languages)), "doc_id", sum(per_lang.values()), fit_rows)
    out = pa.schema([("lang", pa.string()), ("gram", pa.int64()), ("docs", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in common.slices(batch, "text", 1 << 20):
                grams, owner, _ = gram_hashes(common.texts_of(part, "text"), sizes)
                order = np.lexsort((grams, owner))
                grams, owner = grams[order], owner[order]
                new = np.ones(len(grams), bool)
                new[1:] = (grams[1:] != grams[:-1]) | (owner[1:] != owner[:-1])
                grams, owner = grams[new], owner[new]
                names, code = np.unique(np.array(part.column("lang").to_pylist(), object).astype(str), return_inverse=True)
                for i, name in enumerate(names):
                    g, c = np.unique(grams[code[owner] == i], return_counts=True)
                    yield pa.RecordBatch.from_arrays([pa.array([name] * len(g), pa.string()), pa.array(g.view(np.int64)), pa.array(c, pa.int64())], schema=out)

    counted = rows.mapInArrow(run, "lang string, gram long, docs long").groupBy("gram", "lang").agg(F.sum("docs").alias("docs"))
    seen = {r.lang: r.n for r in rows.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    if not seen:
        return Filters.build(np.zeros(0, np.uint64), np.zeros(0, np.uint64), [], sizes=sizes)
    size = F.create_map(*[F.lit(x) for kv in seen.items() for x in kv])
    bit = F.create_map(*[F.lit(x) for i, k in enumerate(languages) for x in (k, i)])
    rated = counted.where(F.col("docs") >= least_docs).withColumn("rate", F.col("docs") / size[F.col("lang")])
    top = rated.groupBy("gram").agg(F.sum("docs").alias("docs"), F.max("rate").alias("top"), F.collect_list(F.struct(bit[F.col("lang")].alias("bit"), "rate")).alias("each"))
    kept = top.orderBy(F.desc("docs"), "gram").limit(most_grams).select("gram", F.transform(F.filter("each", lambda x: x["rate"] >= F.col("top") * share), lambda x: x["bit"]).alias("bits")).toPandas()
    masks = np.array([sum(1 << b for b in bits) for bits in kept["bits"]], np.uint64)
    return Filters.build(kept["gram"].to_numpy(np.int64).view(np.uint64), masks, languages, sizes=sizes)


def annotate(docs: DataFrame, filters: Filters) -> DataFrame:
    """`docs` with lang_pred and score."""
    common.ship(docs.sparkSession)
    schema = common.appended(docs.schema, [T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType())])
    held = docs.sparkSession.sparkContext.broadcast(filters)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in common.slices(batch, "text", 1 << 20):
                names, score = held.value.predict(common.texts_of(part, "text"))
                yield common.with_arrays(part, schema, {"lang_pred": pa.array(names, pa.string()), "score": pa.array(score, pa.float64())})

    return docs.mapInArrow(run, schema)
