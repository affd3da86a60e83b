"""Operator 8: language by compression with a raw-content dictionary per language.

A bounded sample of labelled rows gives each language a zstandard dictionary of
plain text. A text is predicted to be of the language whose dictionary makes it
smallest; where the two smallest differ by less than a share of the smallest it is
rejected. The share is fitted on labelled rows that are in no dictionary, and is at
least one byte. Of equal sizes, the language with the most labelled rows is named.
Letters alone count: the rest becomes one space, and case is folded.

Nulls: a null text, or one without letters, is ``und``, score 0, rejected. Rows with
a null lang or doc_id teach nothing. With no labelled rows all is ``und``. Repeated
rows give repeated results; an empty table gives none. Other columns are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from spectext.llm.tokens import let_go

UNKNOWN = "und"
RESULT_SCHEMA = "doc_id long, held_out boolean, lang_pred string, score double, margin_bytes long, rejected boolean"

#: The fitted sample's bounds: dictionary bytes of a language, rows drawn for it, characters of a row.
DICTIONARY_BYTES, SAMPLE_ROWS, SAMPLE_CHARS = 64 << 10, 160, 2000

LEVEL = 6
#: Bytes that are encoded as one frame: text further on can't lean on the text itself instead of a dictionary.
FRAME = 16 << 10
#: Smaller differences, in bytes over the whole text, reject whatever its length.
MARGIN = 1
#: Fitting the share of the size that a difference must have: characters of a row, the quantile of right answers' shares, the part of it that is asked for.
CUTS, QUANTILE, PART = (100, SAMPLE_CHARS), 0.01, 0.5

_NOT_LETTERS = re.compile(r"[\W\d_]+")


def letters(text: str) -> bytes:
    """The text's letters of Unicode, folded, with one space for whatever else stands between."""
    kept = _NOT_LETTERS.sub(" ", text)
    if not kept.isascii():
        # Numerals like the half or the Roman eight are word characters, but no letters.
        odd = "".join(c for c in set(kept) if not c.isalpha() and c != " ")
        kept = re.sub(f"[ {re.escape(odd)}]+", " ", kept) if odd else kept
    return f" {kept.strip().lower()} ".encode("utf-8", "surrogatepass")


def held_out(doc_id: str = "doc_id") -> Column:
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % 3 == 1, F.lit(False))


def _sample(documents: DataFrame) -> tuple[dict[str, int], dict[str, list[str]]]:
    """(lang -> labelled rows, lang -> drawn texts), from rows that aren't held out.

    The counts cover all rows. The texts are a sample: the rows of a language whose
    hashed doc_id is small, about SAMPLE_ROWS of them.
    """
    known = documents.where(F.col("lang").isNotNull() & F.col("doc_id").isNotNull() & ~held_out())
    counts = {r["lang"]: r["n"] for r in known.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    if not counts:
        return {}, {}
    draw = F.lit(False)
    for lang, n in counts.items():
        bound = min(1.0, SAMPLE_ROWS / n)
        draw = draw | (F.col("lang").eqNullSafe(lang) & (F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)) < int(bound * (1 << 30))))
    rows = known.where(draw & F.col("text").isNotNull()).select("lang", F.xxhash64("doc_id").alias("h"), F.substring("text", 1, SAMPLE_CHARS).alias("text")).collect()
    texts: dict[str, list[str]] = {lang: [] for lang in counts}
    for row in sorted(rows, key=lambda r: (r["lang"], r["h"], r["text"])):
        texts[row["lang"]].append(row["text"])
    return counts, texts


def _dictionaries(counts: dict[str, int], texts: dict[str, list[str]]) -> dict[str, tuple[int, bytes]]:
    held: dict[str, list[bytes]] = {lang: [] for lang in counts}
    for lang, some in texts.items():
        for text in some:
            if sum(map(len, held[lang])) < DICTIONARY_BYTES:
                held[lang].append(letters(text))
    return {lang: (counts[lang], b"".join(parts)[:DICTIONARY_BYTES]) for lang, parts in held.items() if any(len(p) > 2 for p in parts)}


def fit_dictionaries(documents: DataFrame) -> dict[str, tuple[int, bytes]]:
    """lang -> (labelled rows, dictionary), from rows that aren't held out."""
    return _dictionaries(*_sample(documents))


def _share(counts: dict[str, int], texts: dict[str, list[str]]) -> float:
    """The share of its size by which a text's smallest must beat the next: part of what nearly all of one half of the sample have, by the other half's dictionaries."""
    import numpy as np

    classifier = CompressionClassifier(_dictionaries(counts, {lang: some[::2] for lang, some in texts.items()}))
    if len(classifier.langs) < 2:
        return 0.0
    least = []
    for cut in CUTS:
        found = [(lang, classifier.sizes(letters(text[:cut]))) for lang, some in texts.items() for text in some[1::2]]
        found = [(lang, sizes, *sorted(sizes)[:2]) for lang, sizes in found if sizes]
        right = [(next_ - best) / best for lang, sizes, best, next_ in found if next_ - best >= MARGIN and classifier.langs[sizes.index(best)] == lang]
        least.append(float(np.quantile(right, QUANTILE)) if right else 0.0)
    return PART * min(least)


def fit(documents: DataFrame) -> tuple[dict[str, tuple[int, bytes]], float]:
    """(dictionaries, share of the smallest size below which a margin rejects)."""
    counts, texts = _sample(documents)
    return _dictionaries(counts, texts), _share(counts, texts)


class CompressionClassifier:
    """Predicts from the sizes that each language's dictionary leaves."""

    def __init__(self, dictionaries: dict[str, tuple[int, bytes]], share: float = 0.0):
        import zstandard

        self.share = share
        # Ties go to the language with more labelled rows, then by name.
        self.langs = sorted(dictionaries, key=lambda lang: (-dictionaries[lang][0], lang))
        self.by_lang = []
        for lang in self.langs:
            data = dictionaries[lang][1]
            rules = zstandard.ZstdCompressionParameters.from_level(LEVEL, source_size=FRAME, dict_size=len(data), write_content_size=False, write_checksum=False, write_dict_id=False)
            content = zstandard.ZstdCompressionDict(data, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
            content.precompute_compress(compression_params=rules)
            self.by_lang.append(zstandard.ZstdCompressor(dict_data=content, compression_params=rules))

    def sizes(self, data: bytes) -> list[int]:
        """Bytes that each language leaves of a text's letters; none if it has none."""
        if len(data) <= 2:
            return []
        return [sum(len(c.compress(data[i : i + FRAME])) for i in range(0, len(data), FRAME)) for c in self.by_lang]

    def predict(self, text: str | None) -> tuple[str, float, int, bool]:
        """(language, score, margin in bytes, rejected)."""
        data = letters(text or "")
        sizes = self.sizes(data)
        if not sizes:
            return UNKNOWN, 0.0, 0, True
        best = min(range(len(sizes)), key=sizes.__getitem__)
        margin = min((s for i, s in enumerate(sizes) if i != best), default=sizes[best] + len(data)) - sizes[best]
        share = 1 / sum(2.0 ** max(-60, (sizes[best] - s) / 2) for s in sizes)
        return self.langs[best], share, margin, margin < max(MARGIN, self.share * sizes[best])


@lru_cache(maxsize=2)
def _classifier(items: tuple[tuple[str, tuple[int, bytes]], ...], share: float) -> CompressionClassifier:
    return CompressionClassifier(dict(items), share)


def identify(documents: DataFrame, dictionaries: dict[str, tuple[int, bytes]], share: float, keep: tuple[str, ...] = ()) -> DataFrame:
    """documents' doc_id and keep columns with the prediction for each whole text."""
    spark = documents.sparkSession
    # Bounded: DICTIONARY_BYTES for each language.
    shared = spark.sparkContext.broadcast((tuple(sorted(dictionaries.items())), share))
    given = documents.select(F.col("doc_id").cast("long").alias("doc_id"), held_out().alias("held_out"), F.col("text").cast("string").alias("text"), F.struct(*keep).alias("kept") if keep else F.lit(0).alias("kept"))
    schema = RESULT_SCHEMA + (f", kept {given.schema['kept'].dataType.simpleString()}" if keep else "")

    def predict(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        let_go()
        classifier = _classifier(*shared.value)
        for batch in batches:
            found = [classifier.predict(t.as_py()) for t in batch.column(2)]
            kinds = [pa.string(), pa.float64(), pa.int64(), pa.bool_()]
            out = [batch.column(0), batch.column(1), *(pa.array([f[k] for f in found], kind) for k, kind in enumerate(kinds))]
            names = ["doc_id", "held_out", "lang_pred", "score", "margin_bytes", "rejected"]
            if keep:
                out, names = [*out, batch.column(3)], [*names, "kept"]
            yield pa.RecordBatch.from_arrays(out, names=names)

    return given.mapInArrow(predict, schema)


def language_id(documents: DataFrame) -> DataFrame:
    """Fit on the rows that aren't held out, and predict every row."""
    return identify(documents, *fit(documents))


def confident_documents(documents: DataFrame) -> DataFrame:
    """documents without the rows that the classifier rejects; same columns, which may have any names.

    Null texts and texts without letters go. A null doc_id or lang teaches nothing, but its row is judged
    like any other. Repeated rows are judged alike. With no labelled rows all go; an empty table gives none.
    """
    columns = documents.columns
    found = identify(documents, *fit(documents), keep=tuple(columns))
    return found.where(~F.col("rejected")).select(*(F.col("kept")[c].alias(c) for c in columns))
