"""Statistics of a text as built-in column expressions: one pass, no Python, each costly part computed once a row."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import WHITE, bound, without_white, words_of

#: Characters counted as symbols.
SYMBOLS = "[#*$%&|<>]"


def repeated_window_words(words: Column, width: int = 3) -> Column:
    """Words inside ``width``-word windows that occur twice or more in the text, the first occurrence included.

    Windows are compared by 64-bit hash within one text. Texts without a repeat, the usual case, stop after one
    distinct count; the rest sort (hash, place) and merge the covered stretches in one fold: n log n, whatever the text.
    """

    def windows(w):
        return F.transform(F.slice(w, 1, F.greatest(F.size(w) - (width - 1), F.lit(0))), lambda x, i: F.xxhash64(x, *[F.get(w, i + k) for k in range(1, width)]))

    def places(s):
        twice = lambda e, j: (F.get(s, j - 1)["h"] == e["h"]) | (F.get(s, j + 1)["h"] == e["h"])
        return F.sort_array(F.filter(F.transform(s, lambda e, j: F.when(twice(e, j), e["i"])), lambda x: x.isNotNull()))

    def covered(p):
        start = F.struct(F.lit(0).alias("end"), F.lit(0).alias("n"))
        step = lambda a, x: F.struct((x + width).alias("end"), (a["n"] + x + width - F.greatest(a["end"], x)).alias("n"))
        return F.aggregate(p, start, step, lambda a: a["n"])

    def count(t):
        ordered = F.sort_array(F.transform(t, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
        return F.when(F.size(F.array_distinct(t)) == F.size(t), F.lit(0)).otherwise(bound(ordered, lambda s: covered(places(s))))

    return bound(words, lambda w: bound(windows(w), count))


#: The counts each text gets; callers find them as ``_st_<name>``.
COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_upper", "n_marks", "n_digits", "n_distinct")


def with_stats(df: DataFrame, text: str = "text") -> DataFrame:
    """(row, ``_st_`` columns): ``row`` is a struct of all columns of ``df``, so none of their names can clash with the
    statistics; ``row.*`` gives them back. A null text has no words and one line."""
    rows = df.select(F.struct(*[df[c] for c in df.columns]).alias("row"), F.coalesce(df[text], F.lit("")).alias("_st_text"))
    rows = rows.withColumn("_st_words", words_of(F.col("_st_text")))
    t, w = F.col("_st_text"), F.col("_st_words")
    lines = F.split(t, "\n", -1)
    filled = lambda ls: F.filter(ls, lambda x: F.btrim(x, F.lit(WHITE)) != "")
    made = {
        "n_words": F.size(w),
        "word_chars": F.length(without_white(t)),
        "n_symbols": F.regexp_count(t, F.lit(SYMBOLS)),
        "n_dup_lines": bound(filled(lines), lambda ls: F.size(ls) - F.size(F.array_distinct(ls))),
        "n_repeat_words": repeated_window_words(w),
        "n_lines": F.size(lines),
        "n_upper": F.regexp_count(t, F.lit(r"\p{Lu}")),
        "n_marks": F.regexp_count(t, F.lit("[!?]")),
        "n_digits": F.regexp_count(t, F.lit("[0-9]")),
        "n_distinct": F.size(F.array_distinct(w)),
    }
    return rows.select("row", *[v.cast("long").alias(f"_st_{k}") for k, v in made.items()])


def _share(part: str, whole: str) -> Column:
    return F.coalesce(F.expr(f"(1000 * _st_{part}) div nullif(_st_{whole}, 0)"), F.lit(0)).cast("long")


#: What rules are made of: integer features, shares in thousandths, so a threshold means the same everywhere.
FEATURES: dict[str, Column | None] = dict.fromkeys(("symbol_share", "upper_share", "mark_share", "digit_share", "repeat_share", "dup_line_share", "distinct_share", "word_length", "words"))


def with_features(df: DataFrame) -> DataFrame:
    """``_ft_`` columns from the ``_st_`` ones."""
    made = {
        "symbol_share": _share("n_symbols", "word_chars"),
        "upper_share": _share("n_upper", "word_chars"),
        "mark_share": _share("n_marks", "word_chars"),
        "digit_share": _share("n_digits", "word_chars"),
        "repeat_share": _share("n_repeat_words", "n_words"),
        "dup_line_share": _share("n_dup_lines", "n_lines"),
        "distinct_share": _share("n_distinct", "n_words"),
        "word_length": _share("word_chars", "n_words"),
        "words": F.col("_st_n_words"),
    }
    return df.withColumns({f"_ft_{k}": v for k, v in made.items()})


def labelled(docs: DataFrame, labels: DataFrame, max_rows: int, held_out: Column | None = None) -> DataFrame:
    """(doc_id, good 0/1, ``_ft_`` features) of at most ``max_rows`` labelled documents, chosen by a hash of doc_id.

    The bound makes the chosen ids safe to broadcast, so texts are filtered in place and never shuffled. A doc_id
    labelled more than once counts by its lowest label; labels other than 0 and 1 are ignored.
    """
    rows = labels.select(F.col("doc_id").cast("long").alias("_lb_id"), F.col("quality").cast("int").alias("good"))
    rows = rows.filter(F.col("good").isin(0, 1) & F.col("_lb_id").isNotNull())
    if held_out is not None:
        rows = rows.filter(~held_out)
    rows = rows.groupBy("_lb_id").agg(F.min("good").alias("good")).orderBy(F.xxhash64("_lb_id"), "_lb_id").limit(max_rows)
    some = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(rows), F.col("doc_id") == F.col("_lb_id"))
    some = with_features(with_stats(some.select("doc_id", "good", "text")))
    return some.select("row.doc_id", "row.good", *[f"_ft_{k}" for k in FEATURES])


def labelled_rows(docs: DataFrame, labels: DataFrame, max_rows: int, held_out: Column | None = None) -> list[tuple[int, int, tuple[int, ...]]]:
    """The same on the driver, (doc_id, good, features) in order: one pass over the texts, bounded by ``max_rows``."""
    return sorted((r["doc_id"], r["good"], tuple(r[2:])) for r in labelled(docs, labels, max_rows, held_out).collect())
