"""Language identification by compression: the language whose text compresses a document best.

Each language has a zstandard raw-content dictionary of its own text. A document is cut into blocks so that
its own repetitions do not drown the dictionary, every block is compressed with every dictionary, and the smallest
sum wins. The score is the winner's share in a softmax over the sums' bits; ``accepted`` is false where the margin
to the runner-up is under MARGIN of the winner's size.

Dictionaries come from a bounded sample (DICT_BYTES a language, whole documents in hash order, then pieces of documents
too long to be taken whole); languages are read from the labelled rows with letters, and their number, not the number of
documents, is what reaches the driver. A language with little text keeps its small dictionary and the others keep their
large ones: what a dictionary gains on foreign text by size alone is measured and allowed to the small ones. Null texts and
texts without a letter are ``und`` with score 0 and not accepted. An empty table gives no rows; with no labelled row
every text is ``und``. Repeated rows and very long texts need nothing special; further columns are ignored.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathsieve.session import ship

DICT_BYTES, SAMPLE_DOCS, BLOCK_BYTES, LEVEL, MARGIN = 110_000, 600, 4096, 3, 0.01
#: Texts shorter than this are compressed again at a level that finds shorter matches.
SHORT_BYTES, SHORT_LEVEL = 600, 12
#: For the allowance of small dictionaries: so many of the largest ones, cut, on so many pieces of foreign text each.
LARGE, PIECES = 4, 64
#: Digits, symbols and case say nothing about the language and would dilute the matches.
NOT_LETTERS = re.compile(r"[\W\d_]+")
OUT = "doc_id long, lang_pred string, score double, margin double, accepted boolean"


def train(docs: DataFrame, sample_docs: int = SAMPLE_DOCS, dict_bytes: int = DICT_BYTES) -> dict[str, bytes]:
    """language -> dictionary, from rows with text and a non-null lang; about ``sample_docs`` rows a language are read."""
    rows = docs.where("lang IS NOT NULL").where(F.col("text").rlike(r"\p{L}")).select("doc_id", F.col("lang").cast("string"), "text")
    counts = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).collect()}
    if not counts:
        return {}
    spark = ship(docs.sparkSession)
    parts = spark.createDataFrame([(k, min(1.0, sample_docs / n)) for k, n in counts.items()], "lang string, part double")
    key = F.xxhash64("doc_id", F.lit("dictionary"))
    drawn = rows.join(F.broadcast(parts), "lang").where(F.pmod(key, F.lit(1 << 30)) < F.col("part") * (1 << 30))
    piece = dict_bytes // 8
    short = drawn.where(F.length("text") <= piece).select("lang", key.alias("k"), "text")
    texts: dict[str, list[bytes]] = {}
    sizes = dict.fromkeys(counts, 0)

    def take(lang: str, letters: bytes) -> None:
        if letters and sizes[lang] < dict_bytes:
            texts.setdefault(lang, []).append(letters)
            sizes[lang] += len(letters) + 1

    for r in short.orderBy("lang", "k").toLocalIterator():
        take(r["lang"], letters_of(r["text"]))
    if lacking := [k for k, size in sizes.items() if size < dict_bytes]:
        long = drawn.where(F.length("text") > piece).where(F.col("lang").isin(lacking)).select("lang", key.alias("k"), F.col("text").cast("string"))
        pieces = long.mapInArrow(lambda batches: _pieces(batches, piece), "lang string, k long, at int, letters binary")
        for r in pieces.orderBy("lang", "at", "k").toLocalIterator():
            take(r["lang"], bytes(r["letters"]))
    order = sorted(texts, key=lambda k: (-counts[k], k))  # a tie goes to the more frequent language
    return {k: b"\n".join(texts[k])[:dict_bytes] for k in order}


def _pieces(batches: Iterator[pa.RecordBatch], size: int) -> Iterator[pa.RecordBatch]:
    """(lang, k, text) -> (lang, k, at, letters): as many pieces of a long document as one dictionary holds."""
    for batch in batches:
        rows = []
        for lang, k, text in zip(*(c.to_pylist() for c in batch.columns)):
            raw = letters_of(text)
            rows += [(lang, k, at, raw[at * size : (at + 1) * size]) for at in range(min(9, -(-len(raw) // size)))]
        kinds = (pa.string(), pa.int64(), pa.int32(), pa.binary())
        yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], kind) for i, kind in enumerate(kinds)], ["lang", "k", "at", "letters"])


def letters_of(text: str) -> bytes:
    """Lower-cased words of letters, each repeated neighbour once."""
    words = NOT_LETTERS.sub(" ", text.lower()).split()
    return " ".join(w for w, before in zip(words, [None, *words]) if w != before).encode("utf-8", "replace")


def allowances(dictionaries: dict[str, bytes]) -> dict[int, dict[str, float]]:
    """level -> language -> the share of a text's size that the longest dictionary saves on foreign text by its length alone.

    Measured with the longest dictionaries, whole and cut to the language's length, on text of the other languages. Nothing
    is allowed to a dictionary of the greatest length.
    """
    longest = max(map(len, dictionaries.values()), default=0)
    large = [k for k, d in dictionaries.items() if len(d) == longest][:LARGE]
    out: dict[int, dict[str, float]] = {}
    for level, size in ((LEVEL, BLOCK_BYTES), (SHORT_LEVEL, SHORT_BYTES // 2)):
        each = max(1, -(-PIECES // max(1, len(dictionaries))))
        pieces = [(k, d[at : at + size]) for k, d in dictionaries.items() for at in range(0, len(d), max(size, -(-len(d) // each)))]

        def total(length: int) -> int:
            compressors = [(k, Classifier._compressor(dictionaries[k][:length], level)) for k in large]
            return sum(len(c.compress(p)) for k, c in compressors for other, p in pieces if other != k)

        whole, found = total(longest), {longest: 0.0}
        for length in {len(d) for d in dictionaries.values()} - {longest}:
            found[length] = max(0.0, 1 - whole / max(1, total(length)))
        out[level] = {k: found[len(d)] for k, d in dictionaries.items()}
    return out


class Classifier:
    """The compressors of one Python worker; ``allowed`` are the dictionaries' allowances."""

    def __init__(self, dictionaries: dict[str, bytes], allowed: dict[int, dict[str, float]] | None = None):
        allowed = allowances(dictionaries) if allowed is None else allowed
        self.langs = list(dictionaries)
        self.by_level = {
            level: [(self._compressor(dictionaries[k], level), 1 - allowed[level][k]) for k in self.langs] for level in (LEVEL, SHORT_LEVEL)
        }

    @staticmethod
    def _compressor(raw: bytes, level: int) -> zstandard.ZstdCompressor:
        d = zstandard.ZstdCompressionDict(raw, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
        d.precompute_compress(level=level)
        return zstandard.ZstdCompressor(dict_data=d, write_content_size=False, write_dict_id=False)

    def sizes(self, raw: bytes) -> list[float]:
        blocks = [raw[i : i + BLOCK_BYTES] for i in range(0, len(raw), BLOCK_BYTES)]
        if len(raw) >= SHORT_BYTES:
            return [part * sum(len(c.compress(b)) for b in blocks) for c, part in self.by_level[LEVEL]]
        # A byte is coarse on a short text: what is left from each of a few starts is added up.
        words = raw.split()
        tails = [raw] + [b" ".join(words[i:]) for i in range(1, min(8, len(words)))]
        return [part * sum(len(c.compress(t)) for t in tails) / len(tails) for c, part in self.by_level[SHORT_LEVEL]]

    def predict(self, text: str | None) -> tuple[str, float, float, bool]:
        if text is None or not self.langs or not any(map(str.isalpha, text)):
            return "und", 0.0, 0.0, False
        raw = letters_of(text)
        sizes = self.sizes(raw)
        best = min(range(len(sizes)), key=lambda i: (sizes[i], i))
        score = 1 / sum(math.exp(min(0.0, sizes[best] - s)) for s in sizes)
        rest = [s for i, s in enumerate(sizes) if i != best]
        margin = (min(rest) - sizes[best]) / max(1.0, sizes[best]) if rest else 1.0
        return self.langs[best], score, margin, margin >= MARGIN


def identify(docs: DataFrame, dictionaries: dict[str, bytes]) -> DataFrame:
    """Per row: doc_id, lang_pred, score, margin, accepted."""
    sent = ship(docs.sparkSession).sparkContext.broadcast((dictionaries, allowances(dictionaries)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        classifier = Classifier(*sent.value)
        for batch in batches:
            got = [classifier.predict(t) for t in batch.column(1).to_pylist()]
            cols = [pa.array([g[i] for g in got], kind) for i, kind in enumerate((pa.string(), pa.float64(), pa.float64(), pa.bool_()))]
            yield pa.RecordBatch.from_arrays([batch.column(0), *cols], ["doc_id", "lang_pred", "score", "margin", "accepted"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, OUT)
