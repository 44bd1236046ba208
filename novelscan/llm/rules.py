"""Quality rules with cross-document line frequency, in DataFrame functions alone.

Base measures of a text: words, their code points, symbols, repeated lines, and words inside
eight-word windows that occur twice or more. A text fails with under 20 words or with more than
30 in 100 words repeated.

The method looks across documents. Lines are normalised (trimmed, lower case, runs of white space
as one space, digits as 0) and hashed; for every host the distinct texts with a line are counted,
so that exact copies of a document count once. Lines in at least ``least_docs`` texts of a host, or in
more than ``share`` of its texts and at least ``least_shared``, are boilerplate: either suffices, so
that neither a small host nor a huge one keeps its common lines. They are removed, and a document is
rejected when what is left has under ``least_words`` words, or fewer than ``least_left`` of its own.

Texts are split into lines once. The lines are written as narrow rows (host, text hash, line hash,
counts), aggregated before the exchange, and serve both the counts over documents and the removal;
lines above a limit are joined back with them, so a common line is many narrow rows that a skewed
join may split, and no group is gathered.

Null texts have no words and no lines, and fail. A null host is a host of its own. Repeated rows
are one document for the counts and stay separate in the result. Empty input gives an empty table.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ._common import cut, free_name

SPACES = "[\\x20\\x09-\\x0D]+"
WINDOW = 8


def _let(value: Column, use) -> Column:
    """use(value) with value computed once for the row."""
    return F.element_at(F.transform(F.array(value), use), 1)


def _words(text: Column) -> Column:
    return F.filter(F.split(text, SPACES), lambda w: w != "")


def repeated_words(words: Column, window: int = WINDOW) -> Column:
    """Words inside windows of so many words that occur twice or more.

    Windows are compared by hash. A text whose window hashes are all distinct is done after one set;
    otherwise (hash, place) pairs are sorted, those equal to a neighbour kept, and the lengths
    covered by their places summed.
    """
    def marked(grams: Column) -> Column:
        pairs = F.array_sort(F.transform(grams, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))

        def places(p: Column) -> Column:
            n = F.size(p)
            near = lambda x, k: F.coalesce(F.when((k >= 0) & (k < n), F.get(p, k)["h"] == x["h"]), F.lit(False))
            return F.array_sort(F.filter(F.transform(p, lambda x, k: F.when(near(x, k - 1) | near(x, k + 1), x["i"])), lambda i: i.isNotNull()))

        def covered(at: Column) -> Column:
            gaps = F.transform(at, lambda i, k: F.least(F.lit(window), F.coalesce(F.get(at, k + 1) - i, F.lit(window))))
            return F.aggregate(gaps, F.lit(0).cast("long"), lambda a, x: a + x)

        return _let(_let(pairs, places), covered)

    def count(w: Column) -> Column:
        n = F.size(w) - (window - 1)
        grams = F.transform(F.sequence(F.lit(1), n), lambda i: F.xxhash64(F.slice(w, i, window)))
        return F.when(n < 2, F.lit(0).cast("long")).otherwise(
            _let(grams, lambda g: F.when(F.size(F.array_distinct(g)) == F.size(g), F.lit(0).cast("long")).otherwise(marked(g))))

    return _let(words, count)


def text_measures(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", keep: tuple[str, ...] = ()) -> DataFrame:
    """The base measures of every row."""
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    lines = F.filter(F.split(text, "\n"), lambda x: x.rlike("[^\\x20\\x09-\\x0D]"))

    def of_words(w: Column) -> Column:
        return F.struct(
            F.size(w).cast("long").alias("n_words"),
            F.aggregate(w, F.lit(0).cast("long"), lambda a, x: a + F.char_length(x)).alias("word_chars"),
            repeated_words(w).alias("n_repeat_words"))

    found = docs.select(
        id_col, *keep, _let(_words(text), of_words).alias("m"),
        F.char_length(F.regexp_replace(text, "[^#*$%&|<>]+", "")).cast("long").alias("n_symbols"),
        _let(lines, lambda x: F.size(x) - F.size(F.array_distinct(x))).cast("long").alias("n_dup_lines"))
    n, again = F.col("m.n_words"), F.col("m.n_repeat_words")
    return found.select(
        id_col, *keep, n.alias("n_words"), F.col("m.word_chars").alias("word_chars"), "n_symbols", "n_dup_lines", again.alias("n_repeat_words"),
        ((n < 20) | (100 * again > 30 * n)).alias("base_failed"))


def _normal(line: Column) -> Column:
    return F.lower(F.trim(F.regexp_replace(F.regexp_replace(line, SPACES, " "), "[0-9]+", "0")))


def _line_words(normal: Column) -> Column:
    return F.char_length(normal) - F.char_length(F.translate(normal, " ", "")) + 1


def text_lines(docs: DataFrame, *, text_col: str = "text", host_col: str = "source") -> DataFrame:
    """(_host, _text, _line, _n, _words): every distinct text of a host with its distinct normalised lines, and how many rows have them.

    One pass over the texts. A row without a line stands for the text itself, so that texts without
    words count, too, and so that a line's count over that row's gives its occurrences in the text.
    """
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    raw = docs.select(
        F.col(host_col).alias("_host"), F.xxhash64(text).alias("_text"),
        F.explode(F.concat(F.split(text, "\n"), F.array(F.lit(None).cast("string")))).alias("_raw"))
    lines = raw.select("_host", "_text", _normal(F.col("_raw")).alias("_line")).where("_line IS NULL OR _line <> ''")
    hashed = lines.select(
        "_host", "_text", F.when(F.col("_line").isNotNull(), F.xxhash64("_line")).alias("_line"), F.coalesce(_line_words(F.col("_line")), F.lit(0)).alias("_words"))
    return hashed.groupBy("_host", "_text", "_line").agg(F.count(F.lit(1)).alias("_n"), F.max("_words").alias("_words"))


def common_lines(lines: DataFrame, *, least_docs: int, share: float, least_shared: int) -> DataFrame:
    """(_h, _l): lines of a host above a limit. lines are those of text_lines."""
    counts = lines.groupBy("_host", "_line").agg(F.count(F.lit(1)).alias("_docs"))
    sizes = counts.where("_line IS NULL").select(F.col("_host").alias("_h"), F.col("_docs").alias("_texts"))
    often = counts.where("_line IS NOT NULL").where(F.col("_docs") >= min(least_docs, least_shared))
    above = (F.col("_docs") >= least_docs) | ((F.col("_docs") > share * F.col("_texts")) & (F.col("_docs") >= least_shared))
    return often.join(sizes, F.col("_host").eqNullSafe(F.col("_h"))).where(above).select("_h", F.col("_line").alias("_l"))


def removals(docs: DataFrame, *, text_col: str, host_col: str, **limits) -> DataFrame:
    """(_h, _t, _lost, _gone) of every text with common lines: their hashes, and the words that go with them."""
    lines = cut(text_lines(docs, text_col=text_col, host_col=host_col), "lines")
    common = cut(common_lines(lines, **limits), "common")
    rows = lines.where("_line IS NULL").select(F.col("_host").alias("_rh"), F.col("_text").alias("_rt"), F.col("_n").alias("_rows"))
    found = lines.join(common, (F.col("_line") == F.col("_l")) & F.col("_host").eqNullSafe(F.col("_h")))
    lost = found.groupBy(F.col("_host").alias("_h"), F.col("_text").alias("_t")).agg(
        F.collect_list("_line").alias("_lost"), F.sum(F.col("_n") * F.col("_words")).alias("_sum"))
    return cut(
        lost.join(rows, F.col("_h").eqNullSafe(F.col("_rh")) & (F.col("_t") == F.col("_rt")))
        .select("_h", "_t", "_lost", F.expr("_sum div _rows").alias("_gone")), "removals")


def _with_removals(rows: DataFrame, lost: DataFrame, text_hash: str, host_col: str, id_col: str, salts: int = 16) -> DataFrame:
    """rows with lost joined on. Copies of one text may be a third of all rows, so each is dealt to one of some salts."""
    salted = lost.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    own = F.pmod(F.xxhash64(rows[id_col]), F.lit(salts)).cast("int")
    return rows.join(salted, rows[host_col].eqNullSafe(salted["_h"]) & (rows[text_hash] == salted["_t"]) & (own == salted["_salt"]), "left")


def without_common_lines(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", host_col: str = "source",
                         least_docs: int = 20, share: float = 0.05, least_shared: int = 5) -> DataFrame:
    """All rows and columns, with the host's common lines taken out of the text, and n_removed_words.

    The text of a row without common lines is left as it is.
    """
    lost = removals(docs.select(text_col, host_col), text_col=text_col, host_col=host_col, least_docs=least_docs, share=share, least_shared=least_shared)
    mark = free_name(docs, "text_hash")
    rows = docs.withColumn(mark, F.xxhash64(F.coalesce(F.col(text_col).cast("string"), F.lit(""))))
    joined = _with_removals(rows, lost, mark, host_col, id_col)
    gone = lambda line: F.array_contains(lost["_lost"], F.xxhash64(_normal(line)))
    lines = F.split(rows[text_col].cast("string"), "\n")
    left = F.when(lost["_lost"].isNotNull(), F.array_join(F.filter(lines, lambda x: ~gone(x)), "\n")).otherwise(rows[text_col]).alias(text_col)
    return joined.select(*[left if c == text_col else rows[c] for c in docs.columns], F.coalesce(lost["_gone"], F.lit(0)).cast("long").alias("n_removed_words"))


def judge(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", host_col: str = "source", least_docs: int = 20,
          share: float = 0.05, least_shared: int = 5, least_words: int = 20, least_left: float = 0.3) -> DataFrame:
    """Base measures and kept: false where the base rules fail or the removal of common lines leaves too little.

    The removals are those of ``without_common_lines``. Texts are read twice, once split into lines
    and once measured; all else is narrow.
    """
    own = docs.select(F.col(id_col), F.col(text_col), F.col(host_col).alias("_own_host"))
    lost = removals(own, text_col=text_col, host_col="_own_host", least_docs=least_docs, share=share, least_shared=least_shared)
    measured = text_measures(
        own.withColumn("_own_text", F.xxhash64(F.coalesce(F.col(text_col).cast("string"), F.lit("")))), id_col=id_col, text_col=text_col, keep=("_own_host", "_own_text"))
    joined = _with_removals(measured, lost, "_own_text", "_own_host", id_col).withColumn("n_removed_words", F.coalesce("_gone", F.lit(0)).cast("long"))
    left = F.col("n_words") - F.col("n_removed_words")
    depleted = (F.col("n_removed_words") > 0) & ((left < least_words) | (left < least_left * F.col("n_words")))
    return joined.select(
        id_col, "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed",
        (~F.col("base_failed") & ~depleted).alias("kept"), "n_removed_words")
