"""Line dedup by a log-template tree.

A line is a sequence of tokens. The tree has a fixed depth: token count first,
then the leading tokens, where a token with a digit is taken as a variable
field. Lines of one leaf whose tokens mostly agree share a template in which the
differing fields are variable. A template found in ``least_docs`` different texts
or more recurs (one of over ``LONG_TOKENS`` tokens, which clean texts do not share
by chance, from ``LONG_LEAST_DOCS`` on): its lines go, except in the document with
the smallest id that has it.

Only leaves that so many texts reach are looked into, and equal lines
become one row with their texts counted before any of them meet, so a line that
a third of all documents share costs one row a task. Exact copies of a document
count as one text: they are the business of document dedup.

Defined results: null and empty texts have no lines; lines of fewer than
``least_tokens`` tokens always stay; rows that repeat a doc_id count as one
document; a null doc_id sorts last, so its lines are never the first of a
template unless all its documents have none. Extra columns pass through.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..scratch import materialize
from .common import perhaps_in, slices

LEAST_TOKENS = 5
LEADING = 3
LEAST_DOCS = 4
#: A line of more tokens than this recurs from fewer texts on.
LONG_TOKENS, LONG_LEAST_DOCS = 50, 2
SIMILARITY = 0.8
#: Tokens without a digit that a line needs for its other tokens to be variable fields.
FIXED_TOKENS = 2
#: Lines of a template in so many texts are joined with it where they lie, not in one task.
HOT_TEXTS = 2000
VARIABLE = "<*>"
_DIGIT = re.compile(r"\d")


def tokens_of(line: str) -> list[str]:
    """Lower-cased tokens; one with a digit is a variable field, unless that would leave next to nothing fixed."""
    plain = line.lower().split()
    masked = [VARIABLE if _DIGIT.search(t) else t for t in plain]
    return masked if len(plain) - masked.count(VARIABLE) >= FIXED_TOKENS else plain


def leaf_of(tokens: list[str], leading: int = LEADING) -> int:
    """Where the tree puts a line: token count, then the leading tokens."""
    return xxhash.xxh64_intdigest("\x00".join([str(len(tokens)), *tokens[:leading]]).encode()) - (1 << 63)


def _line_rows(docs: DataFrame, leading: int, least_tokens: int, with_form: bool, least_docs: int = LEAST_DOCS) -> DataFrame:
    """(doc_id, body, line, leaf, need[, form]) of every line long enough; ``body`` stands for the text, ``need`` is how many make it recur."""

    def lines(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, "text", 1 << 20):
            out: list[tuple] = []
            for doc, text in zip(part.column("doc_id").to_pylist(), part.column("text").to_pylist(), strict=True):
                if not text:
                    continue
                body = xxhash.xxh64_intdigest(text.encode()) - (1 << 63)
                for k, line in enumerate(text.split("\n")):
                    t = tokens_of(line)
                    if len(t) >= least_tokens:
                        need = min(least_docs, LONG_LEAST_DOCS) if len(t) > LONG_TOKENS else least_docs
                        out.append((doc, body, k, leaf_of(t, leading), need, " ".join(t) if with_form else None))
            if out:
                cols = list(zip(*out, strict=True))
                kinds = (part.schema.field("doc_id").type, pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.string())
                names = ["doc_id", "body", "line", "leaf", "need", "form"]
                keep = 6 if with_form else 5
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols[:keep], kinds[:keep], strict=True)], names[:keep])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.mapInArrow(lines, f"doc_id {kind}, body long, line int, leaf long, need int" + (", form string" if with_form else ""))


class Leaf:
    """Templates of one leaf; a form joins the most similar one, and differing fields become variable."""

    def __init__(self, similarity: float):
        self.similarity = similarity
        self.templates: list[list[str]] = []

    def place(self, tokens: list[str]) -> int:
        best, most = -1, 0.0
        for k, template in enumerate(self.templates):
            fixed = [(a, b) for a, b in zip(template, tokens, strict=True) if a != VARIABLE]
            alike = (sum(a == b for a, b in fixed) + (len(tokens) - len(fixed)) * 0.5) / len(tokens)
            if alike > most:
                best, most = k, alike
        if best < 0 or most < self.similarity:
            self.templates.append(list(tokens))
            return len(self.templates) - 1
        template = self.templates[best]
        for k, (a, b) in enumerate(zip(template, tokens, strict=True)):
            if a != b:
                template[k] = VARIABLE
        return best


def _grow_trees(forms: DataFrame, similarity: float) -> DataFrame:
    """(leaf, form, template): forms in order meet the templates of their leaf."""

    def grow(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        leaf, tree = None, Leaf(similarity)
        for batch in batches:
            out = []
            leaves, texts = batch.column("leaf").to_pylist(), batch.column("form").to_pylist()
            for at, form in zip(leaves, texts, strict=True):
                if at != leaf:
                    leaf, tree = at, Leaf(similarity)
                out.append(tree.place(form.split(" ")))
            yield pa.RecordBatch.from_arrays([batch.column("leaf"), batch.column("form"), pa.array(out, pa.int32())], ["leaf", "form", "template"])

    return forms.select("leaf", "form").repartition("leaf").sortWithinPartitions("leaf", "form").mapInArrow(grow, "leaf long, form string, template int")


def recurring_lines(
    docs: DataFrame,
    *,
    id_col: str = "doc_id",
    text_col: str = "text",
    leading: int = LEADING,
    least_tokens: int = LEAST_TOKENS,
    least_docs: int = LEAST_DOCS,
    similarity: float = SIMILARITY,
) -> DataFrame:
    """(doc_id, body, drop): the line numbers that go from a document's text, with the text's hash."""
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).filter("text IS NOT NULL AND text != ''")
    slim = _line_rows(rows, leading, least_tokens, False, least_docs)
    # bodies of a leaf: counted by distinct (leaf, body), which sums before it shuffles
    busy = slim.select("leaf", "need", "body").distinct().groupBy("leaf", "need").agg(F.count("*").alias("c")).filter("c >= need").select("leaf")
    busy = materialize(busy, "busy")
    # most lines are in no busy leaf: they do not travel. The few others that pass are of too few texts to recur
    lines = materialize(perhaps_in(_line_rows(rows, leading, least_tokens, True, least_docs), busy, "leaf"), "lines")
    forms = materialize(lines.select("leaf", "form").distinct(), "forms")
    trees = materialize(_grow_trees(forms, similarity), "trees")
    placed = lines.join(trees, ["leaf", "form"]).select("doc_id", "body", "line", "leaf", "template", "need")
    placed = materialize(placed, "placed")
    texts = placed.select("leaf", "template", "need", "body").distinct().groupBy("leaf", "template", "need").agg(F.count("*").alias("c"))
    first = placed.groupBy("leaf", "template").agg(F.min("doc_id").alias("keep"))
    recurring = texts.filter("c >= need").join(first, ["leaf", "template"]).select("leaf", "template", "keep", "c")
    recurring = materialize(recurring, "recurring")
    hot = F.broadcast(recurring.filter(F.col("c") >= HOT_TEXTS).drop("c"))  # at most one for each HOT_TEXTS lines
    rest = placed.join(hot, ["leaf", "template"], "left_anti").join(recurring.drop("c"), ["leaf", "template"])
    gone = placed.join(hot, ["leaf", "template"]).unionByName(rest).filter(~F.col("doc_id").eqNullSafe(F.col("keep")))
    return gone.groupBy("doc_id", "body").agg(F.collect_set("line").alias("drop"))


def _rewritten(docs: DataFrame, drops: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """``docs`` with the column ``__drop`` of line numbers."""
    keyed = drops.select(F.col("doc_id").alias("__id"), F.col("drop").alias("__drop")).groupBy("__id").agg(
        F.array_distinct(F.flatten(F.collect_list("__drop"))).alias("__drop")
    )  # rows that repeat a doc_id are one document: what goes from one goes from all
    return docs.join(keyed, F.col(id_col).eqNullSafe(F.col("__id")), "left").drop("__id")


def _kept_text(text_col: str) -> Column:
    lines = F.split(F.coalesce(F.col(text_col), F.lit("")), "\n")
    return F.when(F.col("__drop").isNull(), F.col(text_col)).otherwise(
        F.array_join(F.filter(lines, lambda x, i: ~F.array_contains(F.col("__drop"), i)), "\n")
    )


def dedup_lines(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", **rules) -> DataFrame:
    """One row per document row: doc_id, n_lines, n_dropped, kept_sha256 and the text that stays."""
    drops = recurring_lines(docs, id_col=id_col, text_col=text_col, **rules)
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    out = _rewritten(rows, drops, "doc_id", "text")
    n_lines = F.when(F.coalesce(F.col("text"), F.lit("")) == "", F.lit(0)).otherwise(F.size(F.split("text", "\n")))
    return out.select(
        "doc_id",
        n_lines.cast("long").alias("n_lines"),
        F.coalesce(F.size("__drop"), F.lit(0)).cast("long").alias("n_dropped"),
        F.coalesce(_kept_text("text"), F.lit("")).alias("text"),
    ).withColumn("n_dropped", F.greatest("n_dropped", F.lit(0).cast("long"))).withColumn("kept_sha256", F.sha2("text", 256))


def drop_recurring_lines(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", **rules) -> DataFrame:
    """The documents, all columns, without recurring lines; a text of which no word stays goes too."""
    drops = recurring_lines(docs, id_col=id_col, text_col=text_col, **rules)
    out = _rewritten(docs, drops, id_col, text_col)
    kept = out.withColumn(text_col, _kept_text(text_col)).filter(F.col("__drop").isNull() | F.col(text_col).rlike(r"\S"))
    return kept.select(*docs.columns)
