"""Document fingerprints: threshold-scaled sketches of word shingles.

A text, A-Z lower-cased, is split at white space; each run of `words` words (a shorter text is one shingle) is hashed to
64 bits, and every distinct hash below a fixed fraction of the range is retained. The threshold is the same for all
documents, so sketches of very unequal documents compare: the retained part of one that lies in the other estimates
containment, and the sketch of a union is the union of sketches (`merge`). A text of few words may retain nothing; it
then keeps its least hash, so no text has an empty fingerprint, and equal texts have equal ones. `merge` drops a least
hash that only stood in.

All steps are built-in functions. Neighbours in the order of ids are found without a global sort: ids are cut into
ranges at quantiles, each range is sorted on its own, and the first document of a range is also dealt to the range
before it. Texts are shuffled once. A range has some 2,000 rows, more beyond half a billion documents or where ids
repeat, and is sorted on disk if need be.

Defined cases: null text is empty (one shingle, the empty string); very long texts are whole; ids are read as longs,
others count as null; null ids come first; rows with the same id are
ordered by a hash of their text; the document after the last is the first, which is the document itself where there is only one; an
empty table gives no rows; other columns are not looked at.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .shared import pin, text_of

WORDS, FRACTION, ROWS_PER_RANGE, MOST_RANGES, COARSE = 5, 1 / 4, 2000, 1 << 18, 64


def word_hashes(text: Column) -> Column:
    """A hash of each word."""
    lower = F.translate(text, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    return F.transform(F.filter(F.split(lower, r"[\x20\x09-\x0D]+"), lambda w: w != ""), lambda w: F.xxhash64(w))


def limit_of(fraction: float) -> int:
    """Hashes below it are retained."""
    return int(-(1 << 63) + fraction * (1 << 64))


def add_fingerprint(rows: DataFrame, text: Column, name: str, words: int = WORDS, fraction: float = FRACTION) -> DataFrame:
    """rows with the fingerprint of a text: the sorted hashes of its shingles below the threshold, or the least one."""
    limit = limit_of(fraction)
    h = F.col("__hashes")
    shingle = lambda i: F.xxhash64(*[F.get(h, i + k) for k in range(words)])  # noqa: E731  nulls where a text has fewer words
    rows = rows.withColumn("__hashes", word_hashes(text))
    rows = rows.withColumn("__every", F.transform(F.sequence(F.lit(0), F.greatest(F.size(h) - words, F.lit(0))), shingle))
    rows = rows.withColumns({"__low": F.filter("__every", lambda x: x < limit), "__least": F.array_min("__every")})
    made = F.when(F.size("__low") > 0, F.sort_array(F.array_distinct("__low"))).otherwise(F.array("__least"))
    return rows.withColumn(name, made).drop("__hashes", "__every", "__low", "__least")


def merge(a: Column, b: Column, fraction: float = FRACTION) -> Column:
    """The fingerprint of two documents taken together: a least hash that stood in for none goes where there are others."""
    both = F.sort_array(F.array_union(a, b))
    low = F.filter(both, lambda x: x < limit_of(fraction))
    return F.when(F.size(low) > 0, low).otherwise(F.slice(both, 1, 1))


def containment(a: Column, b: Column) -> Column:
    """The estimated share of a's shingles that b has too."""
    return F.size(F.array_intersect(a, b)) / F.size(a)


def likeness(a: Column, b: Column) -> Column:
    """The estimated Jaccard similarity."""
    both = F.size(F.array_intersect(a, b))
    return both / (F.size(a) + F.size(b) - both)


def shown(fingerprint: Column) -> Column:
    return F.array_join(F.transform(fingerprint, lambda h: F.lower(F.hex(h))), " ")


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = WORDS, fraction: float = FRACTION) -> DataFrame:
    """One row per input row: doc_id, text, fingerprint (sorted array of hashes)."""
    rows = docs.select(F.expr(f"try_cast(`{id_col}` as long)").alias("doc_id"), text_of(text_col).alias("text"))
    return add_fingerprint(rows, F.col("text"), "fingerprint", words, fraction)


def _ranges(ids: DataFrame) -> tuple[Column, bool]:
    """The range of each row, rising with (doc_id, tie), and whether there are null ids."""
    rows, known, low, high = ids.agg(F.count("*"), F.count("doc_id"), F.min("doc_id"), F.max("doc_id")).first()
    wanted = min(MOST_RANGES, max(1, rows // ROWS_PER_RANGE))
    nulls = F.floor((F.col("tie") / F.lit(2.0**64) + 0.5) * COARSE).cast("int") - COARSE - 1
    if not known:
        return nulls, rows > 0
    coarse = min(COARSE, wanted)
    cuts = ids.agg(F.percentile_approx("doc_id", [k / coarse for k in range(1, coarse)], 10_000)).first()[0] if coarse > 1 else []
    cuts = sorted({low - 1, *cuts, high})  # range k holds ids in (cuts[k], cuts[k + 1]]
    fine = -(-wanted // (len(cuts) - 1))
    of = lambda values: F.array(*[F.lit(v) for v in values]).cast("array<long>")
    k = F.size(F.filter(of(cuts[1:-1]), lambda c: c < F.col("doc_id")))
    begin, end = F.get(of(cuts), k), F.get(of(cuts), k + 1)
    within = F.least(F.floor((F.col("doc_id") - begin - 1).cast("double") / (end - begin).cast("double") * fine), F.lit(fine - 1))
    own = (k * fine + within).cast("int")
    return (F.when(F.col("doc_id").isNull(), nulls).otherwise(own) if known < rows else own), known < rows


def with_next(rows: DataFrame, follow: list[str]) -> DataFrame:
    """rows (doc_id, text, ...) with next_<column> of the row that follows in the order of doc_id, for each in follow."""
    ids = rows.select("doc_id")
    range_of, nulls = _ranges(ids)
    # only null ids need the text to be told apart
    tied = rows.withColumn("tie", F.xxhash64("text"))
    null_tie = F.when(F.col("doc_id").isNull(), F.col("tie")) if nulls else F.lit(None).cast("long")
    ranged = tied.withColumns({"range": range_of, "null_tie": null_tie})
    heads = pin(ranged.groupBy("range").agg(F.min(F.struct(F.col("doc_id").isNotNull().alias("known"), "doc_id", "null_tie")).alias("head")))
    last = heads.agg(F.max("range")).first()[0]
    back = F.coalesce(F.lag("range").over(Window.orderBy("range")), F.lit(last))  # one row a range, MOST_RANGES at most
    heads = heads.select(F.col("head.doc_id").alias("head_id"), F.col("head.null_tie").alias("head_tie"), back.alias("to"))
    same = (ranged["doc_id"].eqNullSafe(heads["head_id"]) & F.col("null_tie").eqNullSafe(F.col("head_tie"))) if nulls else ranged["doc_id"] == heads["head_id"]
    marked = ranged.join(F.broadcast(heads), same, "left")
    place = lambda r, tail: F.struct(F.col(r).alias("range"), F.lit(tail).alias("tail"))
    both = F.when(F.col("to").isNull(), F.array(place("range", False))).otherwise(F.array(place("range", False), place("to", True)))
    dealt = marked.select(*rows.columns, "tie", F.explode(both).alias("at")).select(*rows.columns, "tie", "at.*")
    order = Window.partitionBy("range").orderBy("tail", F.col("doc_id").asc_nulls_first(), "tie")
    return dealt.withColumns({f"next_{c}": F.lead(c).over(order) for c in follow}).where("not tail").select(*rows.columns, *[f"next_{c}" for c in follow])


def edited(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = WORDS, fraction: float = FRACTION) -> DataFrame:
    """One row per input row: doc_id, n_chars, edited (the text with its second half replaced by the start of the next
    document), fingerprint, edited_fingerprint, near_edited, near_next (Jaccard estimates), in_edited, in_next (estimates of
    the share of the text's shingles that the other has)."""
    rows = with_next(fingerprints(docs, id_col, text_col, words, fraction), ["text", "fingerprint"])
    n = F.length("text").cast("long")
    rows = rows.select(
        "doc_id", n.alias("n_chars"), "fingerprint", likeness(F.col("fingerprint"), F.col("next_fingerprint")).alias("near_next"), containment(F.col("fingerprint"), F.col("next_fingerprint")).alias("in_next"),
        F.expr("concat(left(text, length(text) - length(text) div 2), left(next_text, length(text) div 2))").alias("edited"),
    )
    rows = add_fingerprint(rows, F.col("edited"), "edited_fingerprint", words, fraction)
    return rows.withColumns({"near_edited": likeness(F.col("fingerprint"), F.col("edited_fingerprint")), "in_edited": containment(F.col("fingerprint"), F.col("edited_fingerprint"))})
