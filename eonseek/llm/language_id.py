"""Language identification by compression with per-language zstandard raw-content dictionaries."""

from __future__ import annotations

import re
from collections.abc import Iterator

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._text import slim

DICT_BYTES, SAMPLE_DOCS, BLOCK_BYTES, LEVEL = 24_576, 400, 1_536, 6
#: Least lead of the best language over the second, as a share of the best size, in encoded bytes.
MIN_MARGIN = 0.004
_SPACE = re.compile(r"[\W\d_]+")
_coders: dict[tuple, list] = {}


def normalise(text: str) -> bytes:
    """Lower-case letters with single spaces: marks, digits and capitals say nothing of the language."""
    return _SPACE.sub(" ", text.lower()).strip().encode()


def train(docs: DataFrame, dict_bytes: int = DICT_BYTES, sample_docs: int = SAMPLE_DOCS, text_col: str = "text", lang_col: str = "lang") -> dict[str, bytes]:
    """A raw-content dictionary for each label, from a bounded sample of the labelled rows.

    Of each language about sample_docs documents are taken, those with the least hashes of their texts (of
    many languages fewer, so that the driver gets at most 4096 texts of 4096 characters), and each of them is in
    the dictionary with its beginning, in the order of the hashes: all give the same number of bytes, but
    those too short for it, whose rest goes to the others.  The two passes read one column, and the text of hashed rows.
    """
    rows = docs.select(F.col(lang_col).cast("string").alias("lang"), F.col(text_col).cast("string").alias("text")).where("lang IS NOT NULL AND text IS NOT NULL AND length(text) > 0")
    counts = {r["lang"]: r["n"] for r in docs.groupBy(F.col(lang_col).cast("string").alias("lang")).agg(F.count("*").alias("n")).where("lang IS NOT NULL").collect()}
    each = max(8, min(sample_docs, 4096 // max(1, len(counts))))
    resolution = 1 << 40
    share = F.create_map(*[x for k, n in sorted(counts.items()) for x in (F.lit(k), F.lit(int(resolution * min(1.0, each / n))))]) if counts else None
    if share is None:
        return {}
    h = F.pmod(F.xxhash64("text"), F.lit(resolution))
    picked = rows.withColumn("h", h).where(F.col("h") < share[F.col("lang")]).select("lang", "h", F.substring("text", 1, 4096).alias("text")).distinct().collect()
    picked.sort(key=lambda r: (r["h"], r["text"]))
    out = {}
    for lang in sorted(counts):
        texts = list(dict.fromkeys(t for r in picked if r["lang"] == lang and (t := normalise(r["text"]))))
        if body := b" ".join(_shares(texts, dict_bytes)):
            out[lang] = body
    return out


def _shares(texts: list[bytes], room: int) -> list[bytes]:
    """Equal beginnings of texts that fill room bytes with a space between each two; short texts leave theirs to the rest."""
    left, out = room + 1, dict.fromkeys(range(len(texts)), b"")
    order = sorted(out, key=lambda i: len(texts[i]))
    for k, i in enumerate(order):
        out[i] = texts[i][: max(0, left // (len(order) - k) - 1)]
        left -= len(out[i]) + 1
    return [t for t in out.values() if t]


def _compressors(dicts: dict[str, bytes], level: int) -> list:
    key = (level, *sorted(dicts.items()))
    if key not in _coders:
        made = []
        for lang in sorted(dicts):
            d = zstandard.ZstdCompressionDict(dicts[lang], dict_type=zstandard.DICT_TYPE_RAWCONTENT)
            d.precompute_compress(level=level)
            made.append(zstandard.ZstdCompressor(level=level, dict_data=d, write_content_size=False, write_checksum=False, write_dict_id=False))
        _coders.clear()
        _coders[key] = made
    return _coders[key]


def sizes(text: str | None, dicts: dict[str, bytes], level: int = LEVEL, block_bytes: int = BLOCK_BYTES) -> list[int]:
    """Compressed size of the whole text, block by block, with each language's dictionary, in sorted order of languages.

    Blocks are compressed one by one: behind its first kilobytes a text would feed on itself, not on the
    dictionary, and the margin would fade with length.
    """
    data = normalise(text or "")
    if not data:
        return [0] * len(dicts)
    blocks = [data[i : i + block_bytes] for i in range(0, len(data), block_bytes)]
    return [sum(len(c.compress(b)) for b in blocks) for c in _compressors(dicts, level)]


def identify(docs: DataFrame, dicts: dict[str, bytes], min_margin: float = MIN_MARGIN, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, language, margin, accepted): the language whose dictionary encodes the text in the fewest bytes.

    margin is the lead over the second language divided by the best size; a document is accepted if it is
    at least min_margin.  Whole texts are encoded, in one narrow pass.  Ties go to the first language in
    alphabetical order, with a margin of 0, and are rejected.  Null and empty texts and texts without a letter
    have a null language and aren't accepted; with a single dictionary the margin is 1.  Null and repeated
    ids keep their rows; an empty table gives an empty result.
    """
    langs = sorted(dicts)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            best, margins, kept = [], [], []
            for text in batch.column(1):
                lang, margin, ok = decide(sizes(text.as_py(), dicts), langs, min_margin)
                best.append(lang)
                margins.append(margin)
                kept.append(ok)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(best, pa.string()), pa.array(margins, pa.float64()), pa.array(kept, pa.bool_())], names=["doc_id", "language", "margin", "accepted"])

    return slim(docs, id_col, text_col).mapInArrow(run, "doc_id long, language string, margin double, accepted boolean")


def decide(size: list[int], langs: list[str], min_margin: float) -> tuple[str | None, float, bool]:
    if not langs or not any(size):
        return None, 0.0, False
    if len(langs) == 1:
        return langs[0], 1.0, True
    order = sorted(range(len(size)), key=lambda i: (size[i], i))
    margin = round((size[order[1]] - size[order[0]]) / size[order[0]], 6)
    return langs[order[0]], margin, margin >= min_margin and margin > 0


def keep_identified(docs: DataFrame, dicts: dict[str, bytes], min_margin: float = MIN_MARGIN, text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """The rows of docs that identify() accepts, with the language decided in lang_col, if docs has it; other columns as they are."""
    langs = sorted(dicts)
    names = docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at = names.index(text_col)
        for batch in batches:
            found = [decide(sizes(t.as_py(), dicts), langs, min_margin) for t in batch.column(at)]
            if lang_col in names:
                k = names.index(lang_col)
                batch = batch.set_column(k, batch.schema.field(k).name, pa.array([x[0] for x in found], pa.string()))
            yield batch.filter(pa.array([x[2] for x in found], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)
