"""Line dedup by a log-template tree.

A line's tokens with a digit are variable. Lines go down a tree of fixed depth: token count, then the leading tokens.
At a leaf, lines that agree on enough tokens share a template, whose differing tokens become variable too. A template
found in ``min_docs`` different documents or more recurs: its lines stay in the document with the smallest id and go
from all others. Lines of fewer than ``min_tokens`` tokens are left alone. Nulls stay null, empty texts stay empty; rows
that repeat an id count as that document's; a null id comes after all others. An empty table gives an empty result.

Only counts of leaves are shuffled for all lines. A leaf with fewer than ``min_docs`` lines, or of one document, holds no
recurring template, so its lines are dropped where they are read: a bitmap of fixed size marks the other leaves. Where
so many leaves are marked that the bitmap is full, more lines are shuffled and the result is the same.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Scratch, free_shuffles

MIN_DOCS, MIN_TOKENS, LEADING, ALIKE = 5, 3, 2, 0.7
#: Size of the bitmap of leaves (8 MB), and of the parts in which Spark builds it.
BITS, PART = 1 << 26, 32768
ANY = "<*>"
SPACE = r"[\x20\x09\x0B-\x0D]+"
LAST = (1 << 63) - 1


def spaced(line) -> F.Column:
    """Tokens by one space. Most lines have single spaces only and skip the pattern."""
    odd = F.contains(line, F.lit("  "))
    for space in "\t\x0b\x0c\r":
        odd = odd | F.contains(line, F.lit(space))
    return F.trim(F.when(odd, F.regexp_replace(line, SPACE, " ")).otherwise(line))


def masked(tokens) -> F.Column:
    return F.when(tokens.rlike("[0-9]"), F.regexp_replace(tokens, "(?<![^ ])[^ 0-9]*+[0-9][^ ]*", ANY)).otherwise(tokens)


def long_enough(tokens: str, n: int) -> F.Column:
    """At least ``n`` tokens; cheaper than a count of all."""
    line = F.col(tokens)
    return (line != "") & (F.substring_index(line, " ", n - 1) != line) if n > 1 else line != ""


def leaf_of(tokens: str) -> F.Column:
    return F.xxhash64(token_count(tokens), masked(F.substring_index(F.col(tokens), " ", LEADING)))


def _lines(text) -> F.Column:
    return F.split(text, "\n")


def token_count(line: str) -> F.Column:
    return F.when(F.col(line) == "", 0).otherwise(F.length(line) - F.length(F.translate(F.col(line), " ", "")) + 1)


def grow(frame: pd.DataFrame, alike: float = ALIKE) -> pd.DataFrame:
    """One leaf, whole at every size: lines in order of frequency join the first template they agree with most, or start
    one. Returns each line's template, with the tokens on which its lines differ as variable."""
    frame = frame.sort_values(["docs", "m"], ascending=[False, True], kind="stable")
    rows = [m.split(" ") for m in frame["m"]]
    words: dict[str, int] = {ANY: 0}
    codes = np.array([[words.setdefault(t, len(words)) for t in r] for r in rows], dtype=np.int32)
    names = list(words)
    need = alike * codes.shape[1]
    vary = np.nonzero((codes != codes[0]).any(0))[0]  # all agree on the other tokens
    need -= codes.shape[1] - len(vary)
    made, zero = np.empty((len(vary), len(codes)), dtype=np.int32), np.zeros((len(vary), len(codes)), dtype=bool)
    n, owner = 0, np.empty(len(codes), dtype=np.int64)
    for i, c in enumerate(codes[:, vary]):
        if n > 64 * len(vary) and len(vary) < 256:  # token by token: bytes only, for the many templates of a large leaf
            agree = np.full(n, np.count_nonzero(c == 0), dtype=np.uint8)
            for r in np.nonzero(c)[0]:
                same = made[r, :n] == c[r]
                same |= zero[r, :n]
                agree += same.view(np.uint8)
        else:
            agree = ((made[:, :n] == c[:, None]) | zero[:, :n] | (c == 0)[:, None]).sum(0)
        k = int(agree.argmax()) if n else -1
        if k < 0 or agree[k] < need:
            k = n
            made[:, k], zero[:, k] = c, c == 0
            n += 1
        else:
            differ = made[:, k] != c
            made[differ, k], zero[differ, k] = 0, True
        owner[i] = k
    whole = np.repeat(codes[:1], n, 0)
    whole[:, vary] = made[:, :n].T
    text = [" ".join(names[t] for t in m) for m in whole]
    return pd.DataFrame({"leaf": frame["leaf"].to_numpy(), "m": frame["m"].to_numpy(), "template": [text[k] for k in owner], "rank": owner, "docs": frame["docs"].to_numpy(), "first": frame["first"].to_numpy()})


def marked(spark: SparkSession, hashes: DataFrame):
    """A test, for a column of longs, of whether ``hashes(h)`` may hold it: one bit for each of ``BITS`` remainders."""
    slot = F.pmod("h", F.lit(BITS)) + 1  # Spark's bitmaps count from one
    parts = hashes.select(slot.alias("slot")).groupBy(F.bitmap_bucket_number("slot").alias("part")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("slot")).alias("bits"))
    bits = np.zeros((BITS + PART - 1) // PART * PART // 8, dtype=np.uint8)
    for row in parts.toLocalIterator():
        at = (row.part - 1) * PART // 8
        bits[at : at + len(row.bits)] = np.frombuffer(bytes(row.bits), dtype=np.uint8)
    sent = spark.sparkContext.broadcast(bits)

    def test(h: pd.Series) -> pd.Series:
        at = h.to_numpy() % BITS
        return pd.Series((sent.value[at >> 3] >> (at & 7).astype(np.uint8)) & 1 == 1)

    return F.pandas_udf(test, "boolean")


def live_lines(scratch: Scratch, docs: DataFrame, min_docs: int = MIN_DOCS, min_tokens: int = MIN_TOKENS) -> DataFrame:
    """``id, text_hash, no, leaf, m`` of the lines whose leaf may hold a recurring template; written, without a shuffle."""
    body = docs.select(F.coalesce("doc_id", F.lit(LAST)).alias("id"), "text")
    each = body.select("id", F.explode(F.array_distinct(_lines(F.col("text")))).alias("line")).select("id", spaced(F.col("line")).alias("line"))
    each = each.where(long_enough("line", min_tokens)).select("id", leaf_of("line").alias("h"))
    leaves = each.groupBy("h").agg(F.count(F.lit(1)).alias("n"), F.min("id").alias("low"), F.max("id").alias("high"))
    may = marked(docs.sparkSession, leaves.where((F.col("n") >= min_docs) & (F.col("low") < F.col("high"))))
    free_shuffles(docs.sparkSession)
    # hashed before lines are made: else the test, which moves next to them, would pass on the text with each line
    each = body.withColumn("text_hash", F.xxhash64("text")).select("id", "text_hash", F.posexplode(_lines(F.col("text"))).alias("no", "line"))
    each = each.select("id", "text_hash", "no", spaced(F.col("line")).alias("line")).where(long_enough("line", min_tokens))
    each = each.withColumn("leaf", leaf_of("line")).where(may("leaf"))
    return scratch.save(each.select("id", "text_hash", "no", "leaf", masked(F.col("line")).alias("m")))


def template_table(scratch: Scratch, live: DataFrame, min_docs: int = MIN_DOCS) -> DataFrame:
    """Lines of recurring templates: ``m, template, docs, first`` (documents with the template, smallest of their ids)."""
    lines = live.select("leaf", "m", "id").distinct().groupBy("leaf", "m").agg(F.count(F.lit(1)).alias("docs"), F.min("id").alias("first"))
    lines = scratch.save(lines)
    counted = lines.join(lines.groupBy("leaf").agg(F.count(F.lit(1)).alias("leaf_lines")), "leaf")
    alone = counted.where((F.col("leaf_lines") == 1) & (F.col("docs") >= min_docs)).select("m", F.col("m").alias("template"), "docs", "first")
    shared = counted.where("leaf_lines > 1").select("leaf", token_count("m").alias("tokens"), "m", "docs", "first")
    grown = shared.groupBy("leaf", "tokens").applyInPandas(lambda frame: grow(frame), "leaf long, m string, template string, rank long, docs long, first long")
    grown = scratch.save(grown)
    totals = grown.groupBy("leaf", "rank").agg(F.sum("docs").alias("at_most"), F.max("docs").alias("at_least"), F.min("first").alias("all_first")).where(f"at_most >= {min_docs}")
    # one document may hold several lines of a template; its documents are counted one by one where that matters
    unsure = grown.join(totals.where(f"at_least < {min_docs}"), ["leaf", "rank"]).select("leaf", "rank", *_keys("m"))
    told = live.select("id", *_keys("m")).join(unsure, ["k", "k2"]).select("leaf", "rank", "id").distinct().groupBy("leaf", "rank").agg(F.count(F.lit(1)).alias("told"))
    totals = totals.join(told, ["leaf", "rank"], "left").where(f"at_least >= {min_docs} OR told >= {min_docs}")
    joined = grown.join(totals, ["leaf", "rank"]).select("m", "template", F.coalesce("told", "at_most").alias("docs"), F.col("all_first").alias("first"))
    return joined.unionByName(alone)


def _keys(line: str) -> list[F.Column]:
    return [F.xxhash64(line).alias("k"), F.xxhash64(F.lit(1), line).alias("k2")]


def drop_recurring_lines(docs: DataFrame, keep=(), min_docs: int = MIN_DOCS, scratch: Scratch | None = None) -> DataFrame:
    """``doc_id, text`` without recurring lines, ``n_lines``, ``n_dropped`` and ``keep``."""
    scratch = scratch or Scratch(docs.sparkSession)
    live = live_lines(scratch, docs, min_docs)
    known = template_table(scratch, live, min_docs).select(*_keys("m"), "first")
    goes = live.select("id", "text_hash", "no", *_keys("m")).join(known, ["k", "k2"]).where("id > first").select("id", "text_hash", "no")
    drops = scratch.save(goes.groupBy("id", "text_hash").agg(F.collect_set("no").alias("drops")))
    free_shuffles(docs.sparkSession)
    body = docs.select("doc_id", "text", *keep, F.xxhash64("text").alias("text_hash"), F.coalesce("doc_id", F.lit(LAST)).alias("id"))

    def rebuild(texts: pd.Series, drops: pd.Series) -> pd.Series:
        out = []
        for text, gone in zip(texts, drops):
            if gone is not None and text is not None:
                gone = set(gone)
                text = "\n".join(x for i, x in enumerate(text.split("\n")) if i not in gone)
            out.append(text)
        return pd.Series(out, dtype="object")

    # merged at every size: the drops grow with the documents, so a plan that sends them whole would not last
    out = body.join(drops.hint("merge"), ["id", "text_hash"], "left")
    n_lines = F.when(F.col("text").isNull(), 0).otherwise(F.size(_lines(F.col("text")))).cast("long")
    dropped = F.when(F.col("drops").isNull(), 0).otherwise(F.size("drops")).cast("long")
    touched = F.when(F.col("drops").isNotNull(), F.col("text"))
    text = F.when(F.col("drops").isNull(), F.col("text")).otherwise(F.pandas_udf(rebuild, "string")(touched, "drops"))
    return out.select("doc_id", text.alias("text"), n_lines.alias("n_lines"), dropped.alias("n_dropped"), *keep)
