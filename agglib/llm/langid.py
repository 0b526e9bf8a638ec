"""Language identification by a bit-sliced Bloom filter over character n-grams.

One table of words, each with a bit for every language, answers for all languages at once: the AND
of the words at an n-gram's hash positions is the set of languages that may have the n-gram. A
text's count for a language is the number of its n-grams with that language's bit, less what false
positives account for; the largest count decides.

Learning: per language, a bounded sample of `sample_docs` labelled rows (the smallest hashes of their
identifiers) is counted by n-gram; the `max_grams` most frequent n-grams whose relative frequency is
at least `share` of the highest among the languages go into the filter. Prediction reads whole texts.

Defined results: null texts and texts without a letter are `und` with score 0, and so is every
text if nothing was learned; otherwise the language with the largest corrected count, ties to the
first by name; a text with letters but no known n-gram gets the first language with score 0. Texts of
any length are read whole, in pieces that carry their last codes on, so that no n-gram is lost or counted
twice. Rows are judged by their texts alone, repeated ones alike. Extra columns are ignored by `identify`;
`keep_known` keeps them; `predict` replaces columns that have its output's names. Empty tables give empty
results.
"""

from __future__ import annotations

import sys
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import trimmed

UNKNOWN = "und"
SIZES = (3, 4)
PIECE = 1 << 19
_MULT = [np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xFF51AFD7ED558CCD)]
_classes: dict[str, np.ndarray] = {}


def _letters() -> np.ndarray:
    """For each code point whether it is a letter; made once a worker."""
    if "letters" not in _classes:
        _classes["letters"] = np.fromiter((chr(i).isalpha() for i in range(sys.maxunicode + 1)), bool, sys.maxunicode + 1)
    return _classes["letters"]


def letter_codes(text: str, piece: int | None = None) -> Iterator[tuple[np.ndarray, int, int]]:
    """Code points of the lower-cased text with each run of other characters as one space, one at either end.

    In pieces: (codes, how many of them the piece before has given already, letters).
    """
    piece, text = piece or PIECE, text.lower()
    tail = np.zeros(0, np.uint32)
    for i in range(0, max(1, len(text)), piece):
        codes = np.frombuffer(text[i : i + piece].encode("utf-32-le", "surrogatepass"), "<u4")
        ok = _letters()[codes]
        begin = [] if i else [32]
        end = [32] if i + piece >= len(text) else []
        spaced = np.concatenate([tail, np.array(begin, np.uint32), np.where(ok, codes, np.uint32(32)), np.array(end, np.uint32)])
        space = spaced == 32
        spaced = spaced[~(space & np.r_[False, space[:-1]])]
        yield spaced, len(tail), int(ok.sum())
        tail = spaced[-(max(SIZES) - 1) :]


def first_gram(carried: int | np.ndarray, n: int):
    """The first n-gram of a piece that the pieces before did not have."""
    return np.maximum(0, carried - (n - 1))


def gram_hashes(codes: np.ndarray, n: int) -> np.ndarray:
    """A 64-bit hash of each n-gram of code points."""
    if len(codes) < n:
        return np.zeros(0, np.uint64)
    wide = codes.astype(np.uint64)
    h = np.full(len(codes) - n + 1, n, np.uint64)
    for i in range(n):
        h = h * _MULT[4] + wide[i : len(wide) - n + 1 + i] * _MULT[i]
    h ^= h >> np.uint64(29)
    h *= _MULT[0]
    h ^= h >> np.uint64(32)
    return h


@dataclass
class LanguageFilter:
    """words[position] has bit l of slice l // 64 for language l."""

    languages: list[str]
    words: np.ndarray
    hashes: int
    false_rate: np.ndarray

    @classmethod
    def build(cls, grams: dict[str, np.ndarray], hashes: int = 3, bits_each: int = 12) -> LanguageFilter:
        languages = sorted(grams)
        most = max([len(g) for g in grams.values()], default=0)
        size = 1 << max(10, int(np.ceil(np.log2(max(1, most * bits_each)))))
        slices = max(1, -(-len(languages) // 64))
        kind = np.uint8 if len(languages) <= 8 else np.uint64
        words = np.zeros((slices, size), kind)
        out = cls(languages, words, hashes, np.zeros(len(languages)))
        for i, lang in enumerate(languages):
            row, bit = words[i // 64], kind(1 << (i % 64))
            for at in out.positions(np.asarray(grams[lang], np.uint64)):
                row[at] |= bit
            out.false_rate[i] = float(((row & bit) != 0).mean()) ** hashes
        return out

    def positions(self, h: np.ndarray) -> Iterator[np.ndarray]:
        mask = np.uint64(self.words.shape[1] - 1)
        a, b = h & np.uint64(0xFFFFFFFF), (h >> np.uint64(32)) | np.uint64(1)
        for k in range(self.hashes):
            yield ((a + np.uint64(k) * b) & mask).astype(np.int64)

    def lookup(self, h: np.ndarray) -> np.ndarray:
        """The language words of n-grams, (slices, n)."""
        found = None
        for at in self.positions(h):
            found = self.words[:, at] if found is None else found & self.words[:, at]
        return found

    def counts(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(hits of each text and language, n-grams of each text, letters of each text)."""
        hits, grams, letters = np.zeros((len(texts), len(self.languages)), np.int64), np.zeros(len(texts), np.int64), np.zeros(len(texts), np.int64)
        held: list[np.ndarray] = []
        of: list[int] = []
        carried: list[int] = []

        def flush() -> None:
            if not held:
                return
            codes = np.concatenate(held)
            starts = np.cumsum([0, *[len(c) for c in held]])[:-1]
            ends = np.r_[starts[1:], len(codes)]
            for n in SIZES:
                found = self.lookup(gram_hashes(codes, n))
                # From the first new n-gram to the last that does not reach into the next text.
                begin = np.minimum(starts + first_gram(np.array(carried), n), found.shape[1])
                stop = np.maximum(begin, ends - n + 1)
                np.add.at(grams, of, stop - begin)
                for i in range(len(self.languages)):
                    bit = (found[i // 64] >> found.dtype.type(i % 64)) & found.dtype.type(1)
                    total = np.r_[0, np.cumsum(bit, dtype=np.int64)]
                    np.add.at(hits[:, i], of, total[stop] - total[begin])
            held.clear()
            of.clear()
            carried.clear()

        size = 0
        for t, text in enumerate(texts):
            for codes, given, n in letter_codes(text):
                letters[t] += n
                held.append(codes)
                of.append(t)
                carried.append(given)
                size += len(codes)
                if size > PIECE:
                    flush()
                    size = 0
        flush()
        return hits, grams, letters

    def corrected(self, hits: np.ndarray, grams: np.ndarray) -> np.ndarray:
        """Hits less what false positives account for."""
        return np.maximum(0.0, (hits - grams[:, None] * self.false_rate) / np.maximum(1e-9, 1 - self.false_rate))

    def predict(self, texts: list[str | None]) -> tuple[list[str], np.ndarray]:
        """(language, score from 0 to 1) of each text."""
        hits, grams, letters = self.counts([t or "" for t in texts])
        if not self.languages:
            return [UNKNOWN] * len(texts), np.zeros(len(texts))
        true = self.corrected(hits, grams)
        best, total = true.argmax(axis=1), true.sum(axis=1)
        score = np.where(total > 0, true.max(axis=1) / np.maximum(total, 1e-12), 0.0)
        none = letters == 0
        return [UNKNOWN if x else self.languages[b] for b, x in zip(best, none, strict=True)], np.where(none, 0.0, np.minimum(1.0, score))

    def known(self, texts: list[str | None], min_share: float, errors: float) -> np.ndarray:
        """Whether a language accounts for min_share of a text's n-grams, and for more than `errors` standard errors of the filter."""
        hits, grams, letters = self.counts([t or "" for t in texts])
        if not self.languages:
            return np.zeros(len(texts), bool)
        true = self.corrected(hits, grams)
        noise = np.sqrt(grams[:, None] * self.false_rate * (1 - self.false_rate)) / np.maximum(1e-9, 1 - self.false_rate)
        return (letters > 0) & ((true >= min_share * grams[:, None]) & (true > errors * noise)).any(axis=1)


def _count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    held: dict[str, list[np.ndarray]] = {}
    size = 0

    def out() -> Iterator[pa.RecordBatch]:
        for lang, parts in held.items():
            grams, n = np.unique(np.concatenate(parts), return_counts=True)
            for i in range(0, len(grams), 50_000):
                some = grams[i : i + 50_000]
                yield pa.RecordBatch.from_pydict({"lang": [lang] * len(some), "gram": some.view(np.int64), "n": n[i : i + 50_000].astype(np.int64)})
        held.clear()

    for batch in batches:
        for lang, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
            for codes, given, _ in letter_codes(text.as_py() or ""):
                held.setdefault(lang, []).extend(gram_hashes(codes, n)[first_gram(given, n) :] for n in SIZES)
                size += len(codes)
            if size > 1 << 21:
                yield from out()
                size = 0
    yield from out()


def learn(labelled: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", sample_docs: int = 1500, max_grams: int = 60_000, share: float = 0.25) -> LanguageFilter:
    """Fit the filter on at most sample_docs rows of each language that `labelled` names."""
    x = labelled.select(F.col(text_col).alias("text"), F.col(lang_col).cast("string").alias("lang"), F.xxhash64(F.col(id_col).cast("string")).alias("h")).where("lang IS NOT NULL AND text IS NOT NULL")
    sizes = {r.lang: r.n for r in x.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    if not sizes:
        return LanguageFilter.build({})
    # Hashes under a bound hold about 1.5 times the sample: few rows are ranked, whatever the table.
    bound = F.lit(None).cast("double")
    for lang, n in sizes.items():
        bound = F.when(F.col("lang") == lang, F.lit(float(min(1.0, (1.5 * sample_docs + 50) / n)))).otherwise(bound)
    near = x.where(F.pmod(F.col("h"), F.lit(1 << 30)) <= bound * float(1 << 30))
    ranked = near.withColumn("r", F.row_number().over(Window.partitionBy("lang").orderBy("h", "text"))).where(F.col("r") <= sample_docs)
    counted = ranked.select("lang", "text").mapInArrow(trimmed(_count), "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    top = counted.withColumn("r", F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "gram"))).where(F.col("r") <= 2 * max_grams)
    table = top.select("lang", "gram", "n").toPandas()  # at most 2 * max_grams a language
    grams: dict[str, np.ndarray] = {}
    table["p"] = table["n"] / table.groupby("lang")["n"].transform("sum")
    table["most"] = table.groupby("gram")["p"].transform("max")
    for lang, rows in table[table["p"] >= share * table["most"]].groupby("lang"):
        rows = rows.sort_values(["n", "gram"], ascending=[False, True], kind="stable").head(max_grams)
        grams[lang] = rows["gram"].to_numpy(np.int64).view(np.uint64)
    return LanguageFilter.build(grams)


def predict(df: DataFrame, model: LanguageFilter, text_col: str = "text", pred: str = "lang_pred", score: str = "score") -> DataFrame:
    """df with the predicted language and its score."""
    shared = df.sparkSession.sparkContext.broadcast(model)  # size follows from max_grams and the languages

    @F.pandas_udf(f"{pred} string, {score} double")
    def guess(texts):
        import pandas as pd

        langs, scores = shared.value.predict([t if isinstance(t, str) else None for t in texts])
        return pd.DataFrame({pred: langs, score: scores})

    found = "__guess"
    while found in df.columns:
        found = f"_{found}"
    return df.withColumn(found, guess(F.col(text_col))).select(*[F.col(f"`{c}`") for c in df.columns if c not in (pred, score)], F.col(f"{found}.{pred}").alias(pred), F.col(f"{found}.{score}").alias(score))


def held_out(doc_id: Column, folds: int = 4, fold: int = 2) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string")) % folds == fold, F.lit(False))


def identify(docs: DataFrame, **options) -> DataFrame:
    """doc_id, held_out, lang_pred, score for every row, learned from the rows that are not held out."""
    x = docs.select(F.col("doc_id"), F.col("text"), F.col("lang"), held_out(F.col("doc_id")).alias("held_out"))
    model = learn(x.where(~F.col("held_out")).where("doc_id IS NOT NULL"), **options)
    return predict(x.select("doc_id", "held_out", "text"), model).select("doc_id", "held_out", "lang_pred", "score")


def keep_known(docs: DataFrame, min_share: float = 0.4, errors: float = 5.0, **options) -> DataFrame:
    """The rows of docs whose language is recognised: its corrected hits are min_share of all n-grams and beyond the filter's noise. Columns stay as they are."""
    model = learn(docs.where(~held_out(F.col("doc_id")) & F.col("doc_id").isNotNull()), **options)
    shared = docs.sparkSession.sparkContext.broadcast(model)  # size follows from max_grams and the languages

    @F.pandas_udf("boolean")
    def known(texts: pd.Series) -> pd.Series:
        return pd.Series(shared.value.known([t if isinstance(t, str) else None for t in texts], min_share, errors))

    return docs.where(known(F.col("text")))
