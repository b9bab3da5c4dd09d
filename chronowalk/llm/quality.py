"""Quality rules by compression bands.

A text is judged by the zstandard ratio (bytes / compressed bytes) of the whole document and of fixed chunks, against
limits that depend on the length: repetitive text compresses too well, noise too badly. Chunks are of 4096 bytes, in
shorter texts of the largest power of two that is less than the text; what is left after the last is a chunk of its own
length. Nulls count as empty texts; empty texts have no words and fail the base rules. Repeated rows are
judged alike; an empty table gives an empty result. Other columns are read only if named in ``keep``.
"""

from __future__ import annotations

from collections import Counter

import pandas as pd
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import WORD_RE

CHUNK_BYTES = 4096
#: Up to so many bytes, the ratio must lie in this band.
BANDS = (
    (128, 0.0, 2.4),
    (256, 0.9, 2.6),
    (512, 1.1, 3.0),
    (1024, 1.2, 3.2),
    (2048, 1.3, 3.6),
    (4096, 1.4, 4.0),
    (16384, 1.5, 4.5),
    (None, 1.6, 5.0),
)
#: A document fails if more than this share of its bytes is in chunks outside the band of their length.
BAD_CHUNKS = 0.1
SYMBOLS = "#*$%&|<>"
MIN_WORDS = 50
#: Base limit: per cent of the words that lie in repeated windows of three.
MAX_REPEAT = 50

RESULT = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, ratio double, bad_chunks double, kept boolean"


def band(n_bytes: int) -> tuple[float, float]:
    return next((lo, hi) for most, lo, hi in BANDS if most is None or n_bytes <= most)


def within(ratio: float, n_bytes: int) -> bool:
    lo, hi = band(n_bytes)
    return lo <= ratio <= hi


def chunks(raw: bytes) -> list[bytes]:
    size = min(CHUNK_BYTES, 1 << (len(raw) - 1).bit_length() - 1)
    return [raw[i : i + size] for i in range(0, len(raw), size)]


def repeated_words(words: list[str]) -> int:
    """Words covered by a window of three that occurs twice or more."""
    windows = list(zip(words, words[1:], words[2:]))
    if len(set(windows)) == len(windows):
        return 0
    count = Counter(windows)
    covered, upto = 0, 0
    for i, w in enumerate(windows):
        if count[w] > 1:
            covered += i + 3 - max(i, upto)
            upto = i + 3
    return covered


def judge(text: str | None, compressor: zstandard.ZstdCompressor) -> tuple:
    text = text or ""
    words = WORD_RE.findall(text)
    lines = [x for x in text.split("\n") if WORD_RE.search(x)]
    repeats = repeated_words(words)
    failed = len(words) < MIN_WORDS or 100 * repeats > MAX_REPEAT * len(words)
    raw = text.encode("utf-8", "surrogatepass")
    ratio = len(raw) / len(compressor.compress(raw)) if raw else 0.0
    bad = 0.0
    if len(raw) > 1:
        bad = sum(len(c) for c in chunks(raw) if not within(len(c) / len(compressor.compress(c)), len(c))) / len(raw)
    kept = not failed and within(ratio, len(raw)) and bad <= BAD_CHUNKS
    return len(words), sum(map(len, words)), sum(map(text.count, SYMBOLS)), len(lines) - len(set(lines)), repeats, failed, ratio, bad, kept


def _judged(texts: pd.Series) -> pd.DataFrame:
    compressor = zstandard.ZstdCompressor(level=3)
    names = [x.split()[0] for x in RESULT.split(", ")]
    return pd.DataFrame([judge(t, compressor) for t in texts], columns=names)


def compression_bands(docs: DataFrame, keep=("doc_id",)) -> DataFrame:
    """The columns ``keep`` and one column for each count, ratio and verdict."""
    return docs.select(*keep, F.pandas_udf(_judged, RESULT)(F.col("text")).alias("judged")).select(*keep, "judged.*")
