"""Quality rules with cross-document line frequency, in DataFrame functions only.

Per document: words, symbols, duplicate lines and words in repeated 3-word windows.  Across
documents: every line is normalised (lower case, digits to 0, white space collapsed) and
hashed; for each host the documents with distinct texts that hold it are counted.  ``cleaned``
removes a line above the limit from the texts of all documents of that host but the first one
(smallest doc_id); a document that keeps too small a share of its words is rejected as depleted.
``query`` and ``filtered`` only judge.  ``cleaned`` also bounds the share by a number of documents,
so that a line which very many documents of a large host hold stays above the limit.

The counting dedupes (host, line, text) before it counts, so a line that a third of all rows
hold is summed on the map side first and no task gathers it.

Edge cases: null or empty text has no words and fails the base rule; a null host is a host of
its own; exact copies count once towards a line's frequency; repeated rows get equal verdicts;
an empty table gives an empty result; extra columns are kept by ``filtered`` and ``cleaned``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .exchange import lineage_cut

#: A document fails with fewer words than this, or with more than this percentage of words in repeated windows.
MIN_WORDS, MAX_REPEATED_PERCENT = 50, 50
#: A line is above the limit in a host from so many documents on, if they are also this share of the host's.
MIN_LINE_DOCS, MAX_LINE_SHARE = 50, 0.05
#: ``cleaned`` counts a line as above the limit from so many documents on, whatever share of the host's they are.
MANY_LINE_DOCS = 1000
#: A document is depleted if lines above the limit hold more than this share of its words.
MAX_REMOVED_SHARE = 0.8

_SPACE = r"[\x20\x09-\x0D]+"
#: The symbols that are counted.
_SYMBOLS = "[#*$%&|<>]"
_SPACES = " \t\n\x0b\f\r"


def words_of(text: Column) -> Column:
    return F.filter(F.split(text, _SPACE), lambda w: w != "")


def windows_of(words: Column) -> Column:
    """Hashes of the 3-word windows of an array of words."""
    n = F.size(words) - 2
    pairs = F.zip_with(F.slice(words, 1, n), F.slice(words, 2, n), lambda a, b: F.struct(a.alias("a"), b.alias("b")))
    return F.when(n > 0, F.zip_with(pairs, F.slice(words, 3, n), lambda ab, c: F.xxhash64(ab["a"], ab["b"], c))).otherwise(F.array().cast("array<bigint>"))


def line_key(line: Column) -> Column:
    """Hash of a normalised line."""
    return F.xxhash64(F.regexp_replace(F.regexp_replace(F.lower(F.trim(line)), r"\s+", " "), r"\p{Nd}", "0"))


def measures(docs: DataFrame, text: str = "text") -> DataFrame:
    """docs with ``n_words``, ``word_chars``, ``n_symbols``, ``n_dup_lines``, ``n_repeat_words`` and ``base_failed`` added; columns of docs with these names are replaced.

    Words in repeated windows: most texts have none, which distinct hashes tell cheaply.  For the
    others equal windows are brought side by side by sorting (hash, place), and the places that
    the repeated windows cover are measured from one place to the next."""
    again = lambda x: F.when(F.col("_again"), x)
    none = F.array(F.lit(None).cast("struct<h:bigint,i:int>"))
    out = docs.withColumn("_t", F.coalesce(F.col(text), F.lit(""))).withColumn("_w", words_of(F.col("_t")))
    out = out.withColumns({
        "n_words": F.size("_w").cast("long"),
        "word_chars": F.length(F.array_join("_w", "")).cast("long"),
        "n_symbols": F.regexp_count("_t", F.lit(_SYMBOLS)).cast("long"),
        "_lines": F.filter(F.split("_t", "\n"), lambda x: F.length(F.trim(x, F.lit(_SPACES))) > 0),
        "_h": windows_of(F.col("_w")),
    })
    out = out.withColumns({
        "n_dup_lines": (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("long"),
        "_again": F.size(F.array_distinct("_h")) < F.size("_h"),
    })
    out = out.withColumn("_p", again(F.array_sort(F.transform("_h", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))))
    out = out.withColumns({"_before": again(F.concat(none, F.slice("_p", 1, F.size("_p") - 1))), "_after": again(F.concat(F.slice("_p", 2, F.size("_p") - 1), none))})
    twin = lambda z: z["_p"]["h"].eqNullSafe(z["_before"]["h"]) | z["_p"]["h"].eqNullSafe(z["_after"]["h"])
    out = out.withColumn("_at", again(F.array_sort(F.transform(F.filter(F.arrays_zip("_p", "_before", "_after"), twin), lambda z: z["_p"]["i"]))))
    step = lambda s, i: F.struct(i.alias("last"), (s["n"] + F.least(F.lit(3), i - s["last"])).alias("n"))
    covered = F.aggregate("_at", F.struct(F.lit(-3).alias("last"), F.lit(0).alias("n")), step, lambda s: s["n"])
    out = out.withColumn("n_repeat_words", F.coalesce(again(covered), F.lit(0)).cast("long"))
    out = out.withColumn("base_failed", (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MAX_REPEATED_PERCENT * F.col("n_words")))
    return out.drop("_t", "_w", "_lines", "_h", "_again", "_p", "_before", "_after", "_at")


def row_key(text: str, host: str, doc: str) -> Column:
    return F.xxhash64(F.col(doc), F.col(host), F.col(text))


def line_hits(docs: DataFrame, text: str, host: str, doc: str, min_docs: int = MIN_LINE_DOCS, max_share: float = MAX_LINE_SHARE, many_docs: int | None = None) -> DataFrame:
    """Every line: the document's key ``_row``, the line's key ``_key``, its words ``_n``, and ``_out`` if it is above the limit and not in the host's first document."""
    base = docs.select(row_key(text, host, doc).alias("_row"), F.coalesce(F.xxhash64(F.col(host)), F.lit(0)).alias("_host"), F.xxhash64(text).alias("_text"), F.col(doc).alias("_doc"), F.col(text).alias("_t"))
    lines = base.select("_row", "_host", "_text", "_doc", F.explode(F.filter(F.split("_t", "\n"), lambda x: F.length(F.trim(x)) > 0)).alias("_line"))
    lines = lines.select("_row", "_host", "_text", "_doc", line_key(F.col("_line")).alias("_key"), F.size(words_of(F.col("_line"))).alias("_n"))
    per_text = lines.groupBy("_host", "_key", "_text").agg(F.min("_doc").alias("_doc"))
    hosts = base.select("_host", "_text").distinct().groupBy("_host").agg(F.count("*").alias("_docs"))
    counted = per_text.groupBy("_host", "_key").agg(F.count("*").alias("_df"), F.min("_doc").alias("_first")).where(F.col("_df") >= min_docs)
    share = max_share * F.col("_docs")
    enough = share if many_docs is None else F.least(share, F.lit(float(many_docs)))
    above = counted.join(hosts, "_host").where(F.col("_df") >= enough).select("_host", "_key", "_first")
    out = F.col("_first").isNotNull() & ~F.col("_doc").eqNullSafe(F.col("_first"))
    return lines.join(above, ["_host", "_key"], "left").select("_row", "_key", "_n", out.alias("_out"))


def marks(docs: DataFrame, text: str = "text", host: str = "source", doc: str = "doc_id", max_removed: float = MAX_REMOVED_SHARE, **limits) -> DataFrame:
    """Per key (``_row``) of documents with lines to remove: the ``_keys`` of these lines, and ``_depleted`` if they hold more than max_removed of the words."""
    removed = F.collect_set(F.when(F.col("_out"), F.col("_key")))
    gone = F.sum(F.when(F.col("_out"), F.col("_n")).otherwise(0))
    out = line_hits(docs, text, host, doc, **limits).groupBy("_row").agg(gone.alias("_gone"), F.sum("_n").alias("_all"), removed.alias("_keys"))
    return out.where(F.size("_keys") > 0).select("_row", "_keys", (F.col("_gone") > max_removed * F.col("_all")).alias("_depleted"))


def depleted(docs: DataFrame, text: str = "text", host: str = "source", doc: str = "doc_id", max_removed: float = MAX_REMOVED_SHARE, **limits) -> DataFrame:
    """Keys (``_row``) of documents that lose more than max_removed of their words with the lines above the limit."""
    gone = F.sum(F.when(F.col("_out"), F.col("_n")).otherwise(0))
    out = line_hits(docs, text, host, doc, **limits).groupBy("_row").agg(gone.alias("_gone"), F.sum("_n").alias("_all"))
    return out.where(F.col("_gone") > max_removed * F.col("_all")).select("_row")


def judged(docs: DataFrame, text: str = "text", host: str = "source", doc: str = "doc_id", **limits) -> DataFrame:
    """docs with the measures and ``kept``: false if the base rules fail or the document is depleted."""
    bad = depleted(docs, text, host, doc, **limits).withColumn("_bad", F.lit(True))
    out = measures(docs, text).withColumn("_row", row_key(text, host, doc)).join(bad, "_row", "left")
    return out.withColumn("kept", ~F.col("base_failed") & F.col("_bad").isNull()).drop("_row", "_bad")


#: Up to so many keys of depleted documents (8 bytes each) are broadcast; beyond, both sides are shuffled.
BROADCAST_KEYS = 1 << 20


def filtered(docs: DataFrame, text: str = "text", host: str = "source", doc: str = "doc_id", **limits) -> DataFrame:
    """The documents that pass, with the columns of docs.

    The texts stay where they are unless very many documents are depleted.  The base verdict goes
    through a generator, which a filter is not pushed below: pushed down, it would be written out
    as one expression in which every measure is computed again and again."""
    lineage_cut(docs.sparkSession)
    bad = depleted(docs, text, host, doc, **limits).checkpoint()
    few = bad.count() <= BROADCAST_KEYS
    names = docs.columns
    out = measures(docs, text).select(*[F.col(c) for c in names], F.explode(F.array(F.col("base_failed"))).alias("_failed"))
    out = out.where("NOT _failed").withColumn("_row", row_key(text, host, doc)).join(F.broadcast(bad) if few else bad, "_row", "left_anti")
    return out.select(*names)


def cleaned(docs: DataFrame, text: str = "text", host: str = "source", doc: str = "doc_id", many_docs: int | None = MANY_LINE_DOCS, **limits) -> DataFrame:
    """The documents that pass, with the columns of docs; their texts are without the lines above the limit, except in the first document of a host.

    The verdict is about the text as it came; the base verdict goes through a generator as in ``filtered``."""
    lineage_cut(docs.sparkSession)
    found = marks(docs, text, host, doc, many_docs=many_docs, **limits).checkpoint()
    few = found.agg(F.coalesce(F.sum(1 + F.size("_keys")), F.lit(0))).first()[0] <= BROADCAST_KEYS
    names = docs.columns
    out = measures(docs, text).select(*[F.col(c) for c in names], F.explode(F.array(F.col("base_failed"))).alias("_failed"))
    out = out.where("NOT _failed").withColumn("_row", row_key(text, host, doc)).join(F.broadcast(found) if few else found, "_row", "left")
    left = F.array_join(F.filter(F.split(F.col(text), "\n"), lambda x: ~F.array_contains("_keys", line_key(x))), "\n")
    out = out.where(~F.coalesce("_depleted", F.lit(False))).withColumn(text, F.when(F.col("_keys").isNull(), F.col(text)).otherwise(left))
    return out.select(*names)


def query(docs: DataFrame) -> DataFrame:
    return judged(docs.select("doc_id", "text", "source")).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")
