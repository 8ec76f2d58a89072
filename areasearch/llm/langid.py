"""Language identification by n-grams in a bit-sliced Bloom filter whose slots hold one bit per language."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .batches import scrambled, slices
from .common import documents, lean_batches

#: Fitting bounds: so many labelled texts per language, of at most so many characters each.
SAMPLE_TEXTS = 300
SAMPLE_CHARS = 20_000
SIZES = (3, 4)
SLOT_BITS = 20
PROBES = 3
#: N-grams that are hashed at once.
CHUNK = 1 << 20
#: Least share of a text's n-grams that its language must hold for the text to count as known. On held-out rows of the given
#: tables clean texts hold 0.49 or more of theirs, random letters less than 0.05, unlearned scripts none.
LEAST_SHARE = 0.2

_LETTERS: list[np.ndarray] = []


def _letters() -> np.ndarray:
    """Code point to itself if it is a letter, else to a space."""
    if not _LETTERS:
        table = np.full(0x110000, 32, dtype=np.uint32)
        is_letter = [c for c in range(0x110000) if not 0xD800 <= c < 0xE000 and chr(c).isalpha()]
        table[is_letter] = is_letter
        _LETTERS.append(table)
    return _LETTERS[0]


def ngram_hashes(texts: list[str], chunk: int = CHUNK) -> tuple[Iterator[tuple[np.ndarray, np.ndarray]], np.ndarray]:
    """Hashes of all n-grams and the number of the text of each, in pieces of ``chunk`` at most; and the letters of each text.

    Texts are lower-cased, runs of other characters than letters become one space.
    """
    pieces = [" " + text.lower() + " " for text in texts]
    if not pieces:
        return iter(()), np.zeros(0, dtype=np.int64)
    codes = _letters()[np.frombuffer("".join(pieces).encode("utf-32-le", "surrogatepass"), dtype=np.uint32)]
    owner = np.repeat(np.arange(len(pieces), dtype=np.int32), [len(p) for p in pieces])
    keep = np.ones(len(codes), dtype=bool)
    keep[1:] = (codes[1:] != 32) | (codes[:-1] != 32) | (owner[1:] != owner[:-1])
    codes, owner = codes[keep], owner[keep]
    letters = np.bincount(owner[codes != 32], minlength=len(texts)).astype(np.int64)

    def hashes():
        for n in SIZES:
            for at in range(0, len(codes) - n + 1, chunk):
                count = min(chunk, len(codes) - n + 1 - at)
                mixed = np.full(count, n, dtype=np.uint64)
                for i in range(n):
                    mixed = mixed * np.uint64(0x100000001B3) + codes[at + i : at + i + count]
                own = owner[at : at + count]
                whole = own == owner[at + n - 1 : at + n - 1 + count]
                yield scrambled(mixed[whole]), own[whole]

    return hashes(), letters


@dataclass
class LanguageFilter:
    """Slots of language bits; ``planes`` is (words of 64 languages, slots)."""

    languages: list[str]
    planes: np.ndarray
    rates: np.ndarray

    def _masks(self, hashes: np.ndarray, plane: int) -> np.ndarray:
        """Bit mask of the languages that hold each n-gram: what its probed slots have in common."""
        limit = np.uint64((1 << SLOT_BITS) - 1)
        found = self.planes[plane][hashes & limit]
        for i in range(1, PROBES):
            found = found & self.planes[plane][(hashes >> np.uint64(i * SLOT_BITS)) & limit]
        return found

    def evidence(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Per text and language, n-grams found less those expected by chance; and the letters and n-grams of each text."""
        parts, letters = ngram_hashes(texts)
        hits = np.zeros((len(texts), len(self.languages)))
        total = np.zeros(len(texts))
        for hashes, owner in parts:
            total += np.bincount(owner, minlength=len(texts))
            for plane in range(len(self.planes)):
                masks = self._masks(hashes, plane)
                for bit in range(min(64, len(self.languages) - plane * 64)):
                    hits[:, plane * 64 + bit] += np.bincount(owner[(masks >> masks.dtype.type(bit)) & masks.dtype.type(1) == 1], minlength=len(texts))
        return np.clip((hits - total[:, None] * self.rates) / (1 - np.minimum(self.rates, 0.999)), 0, None), letters, total

    def predict(self, texts: list[str | None]) -> tuple[list[str], list[float]]:
        """Language and its share of the evidence; ``und`` and 0 for null or a text without letters."""
        found, letters, _ = self.evidence([t or "" for t in texts])
        if not self.languages:
            return ["und"] * len(texts), [0.0] * len(texts)
        best = found.argmax(axis=1)
        share = found[np.arange(len(texts)), best] / np.maximum(found.sum(axis=1), 1e-9)
        return [self.languages[b] if n else "und" for b, n in zip(best, letters)], np.where(letters > 0, np.clip(share, 0, 1), 0.0).tolist()

    def knows(self, texts: list[str | None], least_score: float, least_share: float) -> np.ndarray:
        """Whether the best language has ``least_score`` of the evidence and holds ``least_share`` of the text's n-grams.

        Without any learned language nothing can be told apart: every text with letters is known then.
        """
        found, letters, total = self.evidence([t or "" for t in texts])
        if not self.languages:
            return letters > 0
        best = found.max(axis=1)
        return (letters > 0) & (best >= least_score * found.sum(axis=1)) & (best >= least_share * total)


def build_filter(texts: list[str], langs: list[str], least_rate: float = 2e-5, least_share: float = 0.3) -> LanguageFilter:
    """Fit on labelled texts: a language holds an n-gram whose rate there is not far below its highest rate."""
    languages = sorted(set(langs))
    per_language = []
    for language in languages:
        parts, _ = ngram_hashes([t for t, lang in zip(texts, langs) if lang == language])
        hashes = np.concatenate([h for h, _ in parts]) if parts else np.zeros(0, dtype=np.uint64)
        grams, counts = np.unique(hashes, return_counts=True)
        seen = counts >= 3
        per_language.append((grams[seen], counts[seen] / max(1, len(hashes))))
    every = np.unique(np.concatenate([g for g, _ in per_language])) if per_language else np.zeros(0, dtype=np.uint64)
    rate = np.zeros((len(languages), len(every)))
    for i, (grams, rates) in enumerate(per_language):
        rate[i, np.searchsorted(every, grams)] = rates
    top = rate.max(axis=0, initial=0)
    member = (rate >= least_rate) & (rate >= least_share * top)
    limit = np.uint64((1 << SLOT_BITS) - 1)
    kind = np.uint8 if len(languages) <= 8 else np.uint64
    planes = np.zeros((max(1, -(-len(languages) // 64)), 1 << SLOT_BITS), dtype=kind)
    for i in range(len(languages)):
        for probe in range(PROBES):
            planes[i // 64][(every[member[i]] >> np.uint64(probe * SLOT_BITS)) & limit] |= kind(1 << (i % 64))
    fill = np.array([((planes[i // 64] >> kind(i % 64)) & kind(1)).mean() for i in range(len(languages))])
    return LanguageFilter(languages, planes, fill**PROBES)


def held_out(doc_id: str = "doc_id"):
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % 3 == 1, F.lit(False))


def fit(docs: DataFrame, texts_per_language: int = SAMPLE_TEXTS) -> LanguageFilter:
    """Filter fitted on a bounded, repeatable sample of the labelled rows of ``docs`` that are not held out."""
    usable = docs.where(F.col("text").isNotNull() & F.col("lang").isNotNull() & ~held_out() & (F.length("text") <= SAMPLE_CHARS) & F.col("doc_id").isNotNull())
    mark = F.crc32(F.col("doc_id").cast("string").cast("binary"))
    marked = usable.select("doc_id", "lang", mark.alias("mark"))
    # low marks only, some three times as many as are wanted, so that no task sees a language's rows
    rate = F.least(F.lit(1.0), F.lit(3.0 * texts_per_language) / F.count(F.lit(1)))
    low = F.broadcast(marked.groupBy("lang").agg((rate * F.lit(float(1 << 32))).alias("limit")))  # one row a label
    few = marked.join(low, "lang").where(F.col("mark") <= F.col("limit"))
    ids = few.withColumn("nth", F.row_number().over(Window.partitionBy("lang").orderBy("mark", "doc_id")))
    chosen = ids.where(F.col("nth") <= texts_per_language).select("doc_id").distinct()
    rows = usable.select("doc_id", "text", "lang").join(F.broadcast(chosen), "doc_id", "left_semi").orderBy("doc_id", "text", "lang").collect()
    return build_filter([r.text for r in rows], [r.lang for r in rows])


def identify(docs: DataFrame, model: LanguageFilter, pred: str = "lang_pred", score: str = "score") -> DataFrame:
    """``docs`` with predicted language and score added; only the text is looked at.

    A null text, or one without a letter, is ``und`` with score 0; repeated rows get the same answer; an empty table stays
    empty. Arrow batches of the session are made small from here on, as whole texts are sent.
    """
    lean_batches(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(model)  # of the size of the slots, whatever the data
    schema = docs.select("*", F.lit("").alias(pred), F.lit(0.0).alias(score)).schema

    def run(batches):
        model = shared.value
        for batch in slices(batches):
            names, scores = model.predict(batch.column(batch.schema.get_field_index("text")).to_pylist())
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(names, pa.string()), pa.array(scores, pa.float64())], names=[*batch.schema.names, pred, score])

    return docs.mapInArrow(run, schema)


def accepted(docs: DataFrame, model: LanguageFilter, least_score: float = 0.0, least_share: float = 0.0) -> DataFrame:
    """Rows whose language the filter knows; the columns stay as they are. A null text or one without letters is rejected."""
    lean_batches(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        model = shared.value
        for batch in slices(batches):
            texts = batch.column(batch.schema.get_field_index("text")).to_pylist()
            yield batch.filter(pa.array(model.knows(texts, least_score, least_share), pa.bool_()))

    return docs.mapInArrow(run, docs.schema)


def op3_language_id(spark, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    model = fit(docs)
    slim = docs.select("doc_id", held_out().alias("held_out"), "text")
    return identify(slim, model).drop("text")
