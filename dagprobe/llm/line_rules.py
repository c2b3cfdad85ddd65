"""Quality rules with cross-document line frequency, in DataFrame operations only.

Lines are normalised and hashed, and each hash counts the distinct documents of its host that hold it (equal texts
count once: a copied document is not boilerplate). Lines over the limit are removed, except from the first document
that holds them (so the text itself is not lost), and a document that little is left of is rejected. Inside, the
columns of the input travel in one struct, so their names meet none of the operator's.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dagprobe.llm.common import BLANK_RUN, materialise, row_key, small_or_none

#: A line is over the limit when more documents of its host than this hold it, however large the host.
LINE_DOCS = 5
#: A document is depleted when less than this share of its words' code points is left.
LEAST_LEFT = 0.3
#: So many over-limit lines, and of one host so many, are sent to all executors as lists; beyond that they are joined by shuffle.
BROADCAST_LINES, BROADCAST_OF_HOST = 50_000, 2000
#: Parts that a line held by many documents is dealt to in that join.
SALTS = 16


def words_of(text: Column) -> Column:
    return F.filter(F.split(text, BLANK_RUN), lambda w: w != "")


def lines_of(text: Column) -> Column:
    """Lines split at \\n that hold a word."""
    return F.filter(F.split(text, "\n"), has_word)


def has_word(line: Column) -> Column:
    return F.rlike(line, F.lit(r"[^\x20\x09-\x0D]"))


def line_hash(line: Column) -> Column:
    """Hash of a line in lower case, with its words one space apart."""
    one_apart = F.when(F.rlike(line, F.lit(r"[\x20\x09-\x0D]{2}|[\x09-\x0D]")), F.regexp_replace(line, BLANK_RUN, " ")).otherwise(line)
    return F.xxhash64(F.trim(F.lower(one_apart)))


def let(value: Column, use) -> Column:
    """use(value) with the value computed once per row, also where `use` reads it inside lambdas and wherever the optimiser moves it."""
    return F.get(F.transform(F.array(value), use), 0)


def repeated_window_words(words: Column) -> Column:
    """The number of words that lie in a 3-word window found twice or more in their array.

    A window's start goes into the low bits of its hash, so that one sort of longs puts equal windows side by side
    and still tells where they are; long arrays stay at n log n.
    """
    bits = lambda w: F.length(F.bin(F.size(w).cast("long")))
    left, right = (lambda x, b: F.call_function("shiftleft", x, b)), (lambda x, b: F.call_function("shiftright", x, b))
    window = lambda w, i: F.xxhash64(F.get(w, i), F.get(w, i + 1), F.get(w, i + 2))
    packed = lambda w, b: F.sort_array(F.transform(F.sequence(F.lit(0), F.size(w) - 3), lambda i: left(window(w, i), b).bitwiseOR(i.cast("long"))))
    same = lambda x, y, b: F.coalesce(right(x, b) == right(y, b), F.lit(False))
    twice = lambda s, b: F.filter(s, lambda x, i: same(x, F.get(s, i + 1), b) | same(x, F.get(s, i - 1), b))
    starts = lambda s, b: F.sort_array(F.transform(twice(s, b), lambda x: x.bitwiseAND(left(F.lit(1).cast("long"), b) - 1)))
    gaps = lambda p: F.zip_with(p, F.slice(p, 2, F.greatest(F.size(p), F.lit(1))), lambda x, y: F.least(F.coalesce(y - x, F.lit(3).cast("long")), F.lit(3).cast("long")))
    covered = lambda p: F.aggregate(gaps(p), F.lit(0).cast("long"), lambda acc, x: acc + x)
    counted = let(words, lambda w: let(bits(w), lambda b: let(packed(w, b), lambda s: let(starts(s, b), covered))))
    return F.when(F.size(words) >= 4, counted).otherwise(F.lit(0).cast("long"))


ADDED = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "cleaned")


def carried(docs: DataFrame) -> DataFrame:
    """q_doc (the whole row), q_id, q_host, q_text (null: empty), q_row (a key by id and text)."""
    text = F.col("text")
    return docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("q_doc"), F.col("doc_id").alias("q_id"), F.col("source").alias("q_host"), F.coalesce(text, F.lit("")).alias("q_text"), row_key().alias("q_row"))


def base_rules(rows: DataFrame) -> DataFrame:
    """Adds n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed to rows of `carried`."""
    text = F.col("q_text")
    df = rows.withColumn("q_words", words_of(text)).withColumn("q_lines", lines_of(text))
    df = df.withColumns(
        {
            "n_words": F.size("q_words").cast("long"),
            "word_chars": F.length(F.array_join("q_words", "")).cast("long"),
            "n_symbols": (F.length(text) - F.length(F.regexp_replace(text, r"[#*$%&|<>]+", ""))).cast("long"),
            "n_dup_lines": (F.size("q_lines") - F.size(F.array_distinct("q_lines"))).cast("long"),
        }
    )
    df = df.withColumn("n_repeat_words", repeated_window_words(F.col("q_words"))).drop("q_words", "q_lines")
    return df.withColumn("base_failed", (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words")))


def frequent_lines(rows: DataFrame, line_docs: int = LINE_DOCS) -> DataFrame:
    """rows of `carried` -> host, line, first_doc, n_docs of the lines over the limit. Documents of one host with equal texts count once."""
    each = rows.select(F.col("q_host").alias("host"), F.col("q_id").alias("doc_id"), F.xxhash64("q_text").alias("text_hash"), F.array_distinct(F.transform(lines_of(F.col("q_text")), line_hash)).alias("lines"))
    # One row for each distinct line of a document; partial sums leave one for each key and task before any shuffle.
    held = each.select("host", "doc_id", "text_hash", F.explode("lines").alias("line"))
    counted = held.groupBy("host", "line", "text_hash").agg(F.min("doc_id").alias("doc_id")).groupBy("host", "line").agg(F.count("*").alias("n_docs"), F.min("doc_id").alias("first_doc"))
    return counted.where(F.col("n_docs") > line_docs).select("host", "line", "first_doc", "n_docs")


def removed_lines(rows: DataFrame, line_docs: int = LINE_DOCS) -> DataFrame:
    """Adds q_lost: the array of line hashes to remove from the row's text."""
    often = materialise(frequent_lines(rows, line_docs), "frequent")
    own = F.transform(lines_of(F.col("q_text")), line_hash)
    none = F.array().cast("array<bigint>")
    if small_or_none(often, BROADCAST_LINES) is not None and not often.groupBy("host").count().where(F.col("count") > BROADCAST_OF_HOST).limit(1).count():
        by_host = F.broadcast(often.groupBy(F.col("host").alias("of_host")).agg(F.collect_list(F.struct("line", "first_doc")).alias("often")))
        joined = rows.join(by_host, F.col("q_host").eqNullSafe(F.col("of_host")), "left")
        over = F.transform(F.filter("often", lambda x: ~x["first_doc"].eqNullSafe(F.col("q_id"))), lambda x: x["line"])
        return joined.withColumn("q_lost", F.coalesce(F.array_intersect(own, over), none)).drop("of_host", "often")
    # Too many to send around: salted, so that a line that is everywhere in a host is dealt to several tasks.
    right = often.select(F.col("host").alias("of_host"), F.col("line").alias("of_line"), "first_doc", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("of_salt"))
    held = rows.select("q_id", "q_row", "q_host", F.explode(F.array_distinct(own)).alias("line")).withColumn("salt", F.pmod(F.col("q_row"), F.lit(SALTS)).cast("int"))
    hits = held.join(right, F.col("q_host").eqNullSafe(F.col("of_host")) & (F.col("line") == F.col("of_line")) & (F.col("salt") == F.col("of_salt"))).where(~F.col("first_doc").eqNullSafe(F.col("q_id")))
    lost = hits.groupBy(F.col("q_row").alias("lost_row"), F.col("q_host").alias("lost_host")).agg(F.collect_set("line").alias("lost"))
    joined = rows.join(lost, (F.col("q_row") == F.col("lost_row")) & F.col("q_host").eqNullSafe(F.col("lost_host")), "left")
    return joined.withColumn("q_lost", F.coalesce("lost", none)).drop("lost_row", "lost_host", "lost")


def left_over(lost: Column) -> Column:
    """The text's lines without the lost ones; lines without a word stay, and a null text is null."""
    keep = lambda gone: lambda x: ~has_word(x) | ~F.array_contains(gone, line_hash(x))
    whole = F.col("q_doc")["text"]
    return let(lost, lambda gone: F.when(F.size(gone) == 0, whole).otherwise(F.array_join(F.filter(F.split(F.col("q_text"), "\n"), keep(gone)), "\n")))


def judged(docs: DataFrame, line_docs: int = LINE_DOCS, least_left: float = LEAST_LEFT) -> DataFrame:
    """q_doc, the input's row as it came, and the columns that quality_rules adds."""
    df = base_rules(removed_lines(carried(docs), line_docs))
    df = df.withColumn("cleaned", left_over(F.col("q_lost")))
    left = F.length(F.regexp_replace(F.coalesce("cleaned", F.lit("")), BLANK_RUN, ""))
    depleted = (F.size("q_lost") > 0) & (left < least_left * F.col("word_chars"))
    return df.withColumn("kept", ~F.col("base_failed") & ~depleted).select("q_doc", *ADDED)


def quality_rules(docs: DataFrame, line_docs: int = LINE_DOCS, least_left: float = LEAST_LEFT) -> DataFrame:
    """docs(doc_id, text, source, ...) -> the input's columns and n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept, cleaned.

    One row for each input row, repeated rows included; an empty table gives none. A null text has no words and fails
    the base rules; null is a host of its own; a null doc_id is never the first document of a line, and of documents
    that tie for it those of the smallest doc_id all are. Texts are read whole, however long. cleaned is the text
    without its over-limit lines (null stays null). Columns of the input that are named like added ones are replaced;
    `judged` keeps both.
    """
    return judged(docs, line_docs, least_left).select(*[F.col("q_doc")[c].alias(c) for c in docs.columns if c not in ADDED], *ADDED)
