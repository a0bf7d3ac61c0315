"""Document fingerprints from terms of a middle document frequency, in DataFrame functions only.

A lexicon holds the terms whose share of documents lies within a band (the band of
inverse document frequencies). From it, randomised subsets are drawn by hashing: ``DRAWS`` subsets of each of several
densities, those of one density disjoint. For each subset the document's distinct terms are sorted and
hashed. A fingerprint is the list of these hashes with their subsets' numbers; subsets in which the
document has no term are left out. A text without any term of the lexicon has the hash of its whole
text instead (``*``). Likeness is the share of equal hashes among the subsets in which
either text has terms; the densities are so thin that half a text leaves many subsets as they were.

The lexicon has at most (mean distinct terms of a document) / ``least`` terms, however many
documents there are; that is counted, and beyond ``most_terms`` an error asks for a narrower band. It is one
array of small maps, by a hash of the term, which a scalar subquery gives to all tasks, so that terms are
looked up within the row and no row is made for a term of a text.

Rows count in the order of doc_id (null last), then md5 of the text, so repeated ids have a defined
order; the row after the last is the first. Windows hold 256 neighbouring ids; where ids repeat so that there are over
``HOT`` rows, and for null ids, they hold one id's rows by the beginning of that md5. Null texts are empty. In an empty table there
is nothing to compare; a table of one row is its own successor. Equal texts have equal
fingerprints.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import digest, text_of, written

LEAST, MOST = 0.002, 0.30
DENSITIES = (64, 1024)  # one term in so many
DRAWS = 64
SPLIT = r"[^\p{L}\p{N}]+"
HEXITS = 12
KEY = ["fam", "within"]
FAMILY, HOT = 8, 4096  # bits of neighbouring ids; rows of these beyond which they are split


def terms_of(text: Column) -> Column:
    """Distinct lower-case terms; an empty one may be among them."""
    return F.array_distinct(F.split(F.lower(text), SPLIT))


def _subset(d: int, hexits: Column) -> Column:
    """The number of the subset of density ``d`` that three hexits draw, as three digits; null where none does."""
    drawn = F.conv(hexits, 16, 10).cast("int") % DENSITIES[d]
    return F.when(drawn < DRAWS, F.lpad((drawn + d * DRAWS).cast("string"), 3, "0"))


def lexicon(docs: DataFrame, least: float = LEAST, most: float = MOST) -> DataFrame:
    """(term, keys): the band's terms, each with its subsets' numbers put before it."""
    n = docs.count()
    counted = docs.select(F.explode(terms_of(text_of())).alias("term")).groupBy("term").agg(F.count("*").alias("df"))
    band = counted.filter((F.col("term") != "") & (F.col("df") >= least * n) & (F.col("df") <= most * n))
    subsets = F.array(*[F.concat(_subset(d, F.substring(F.md5("term"), 1 + 3 * d, 3)), "term") for d in range(len(DENSITIES))])
    return band.select("term", F.array_compact(subsets).alias("keys"))


def lookup_table(words: DataFrame, n: int) -> Column:
    """The lexicon as one array of ``n`` maps from term to keys, the map's place being the term's hash."""
    held = words.groupBy(F.pmod(F.xxhash64("term"), F.lit(n)).alias("b")).agg(F.map_from_entries(F.collect_list(F.struct("term", "keys"))).alias("m"))
    every = words.sparkSession.range(n).withColumnRenamed("id", "b").join(held, "b", "left")
    return every.agg(F.transform(F.array_sort(F.collect_list(F.struct("b", "m")), lambda x, y: (x["b"] - y["b"]).cast("int")), lambda x: x["m"]).alias("t")).scalar()


def _keys(text: Column, table: Column, n: int) -> Column:
    """The keys of a text's terms in the lexicon, sorted: by subset, then by term."""

    def found(t: Column) -> Column:
        return F.array_compact(F.transform(terms_of(text), lambda x: F.try_element_at(F.get(t, F.pmod(F.xxhash64(x), F.lit(n)).cast("int")), x)))

    return F.sort_array(F.flatten(F.flatten(F.transform(F.array(table), found))))


def _hashes(keys: Column, text: Column) -> Column:
    """``subset:hash`` of every subset, from sorted keys (bound once, as each is looked at beside the one before it)."""
    number = lambda k: F.substring(k, 1, 3)

    def joined(keys: Column) -> Column:
        parts = F.transform(keys, lambda k, i: F.when((i > 0) & (number(F.get(keys, i - 1)) == number(k)), F.concat(F.lit(" "), F.substr(k, F.lit(4)))).otherwise(F.concat(F.lit("\n"), k)))
        return F.transform(F.filter(F.split(F.array_join(parts, ""), "\n"), lambda p: p != ""), lambda p: F.concat(number(p), F.lit(":"), F.substring(F.md5(p), 1, HEXITS)))

    return F.when(F.size(keys) > 0, F.flatten(F.transform(F.array(keys), joined))).otherwise(F.array(F.concat(F.lit("*:"), F.substring(F.md5(text), 1, HEXITS))))


def with_prints(rows: DataFrame, text: str, out: str, table: Column, n: int) -> DataFrame:
    """``rows`` with the fingerprint of the column ``text``."""
    names = rows.columns
    rows = rows.select(*names, table.alias("table"))  # a subquery may not stand in a higher-order function; the optimiser puts it there
    return rows.select(*names, _keys(F.col(text), F.col("table"), n).alias("own_keys")).select(*names, _hashes(F.col("own_keys"), F.col(text)).alias(out))


def successors(families: DataFrame) -> DataFrame:
    """(fam, within, next_fam, next_within) over distinct families, the last followed by the first; each task orders a range of them."""
    own = F.struct(*KEY)
    placed = written(families.repartitionByRange(*KEY).select(*KEY, F.spark_partition_id().alias("part")), "families")
    first = placed.groupBy("part").agg(F.min(own).alias("first"))  # one row for each range
    whole = Window.orderBy("part")
    entry = first.select("part", F.coalesce(F.lead("first").over(whole), F.min("first").over(Window.partitionBy())).alias("entry"))
    inside = placed.withColumn("following", F.lead(own).over(Window.partitionBy("part").orderBy(*KEY)))
    following = F.coalesce("following", "entry")
    return inside.join(F.broadcast(entry), "part").select(*KEY, following["fam"].alias("next_fam"), following["within"].alias("next_within"))


def in_families(rows: DataFrame, hot: int = HOT) -> DataFrame:
    """``rows`` (doc_id, text, ...) with their family (fam, within), in the order of the rows, and ``tie``, by which a family's rows of one id are ordered."""
    rows = rows.withColumns({"tie": F.md5("text"), "fam": F.shiftright("doc_id", FAMILY)})
    crowded = rows.filter("fam is not null").groupBy("fam").agg(F.count("*").alias("n")).filter(F.col("n") > hot).select("fam", F.lit(1).alias("split"))
    crowded = written(crowded, "crowded")
    count = crowded.count()
    rows = rows.join(F.broadcast(crowded) if count <= 100_000 else crowded, "fam", "left") if count else rows.withColumn("split", F.lit(None).cast("int"))
    place = F.coalesce(F.col("doc_id").bitwiseAND((1 << FAMILY) - 1), F.lit(0)) * (1 << 20) + F.conv(F.substring("tie", 1, 5), 16, 10).cast("bigint") + 1
    within = F.when(F.col("fam").isNull() | F.col("split").isNotNull(), place).otherwise(F.lit(0).cast("bigint"))
    return rows.withColumns({"within": within, "fam": F.coalesce("fam", F.lit(1 << 56))}).drop("split")


def first_of_families(rows: DataFrame) -> DataFrame:
    return rows.withColumn("place", F.row_number().over(Window.partitionBy(*KEY).orderBy("doc_id", "tie"))).filter("place = 1").drop("place")


def with_next(rows: DataFrame, first: DataFrame, value: str, out: str) -> DataFrame:
    """``rows`` (with their family) and ``value`` of the next row in order; ``first`` are the first rows of the families."""
    w = Window.partitionBy(*KEY).orderBy("doc_id", "tie")
    inside = rows.withColumns({out: F.lead(value).over(w), "last": F.lead("tie").over(w).isNull()})
    crossing = first.select(F.col("fam").alias("next_fam"), F.col("within").alias("next_within"), F.col(value).alias("crossing"))
    # joined on the family alone, by which the rows are dealt out already
    joined = inside.join(successors(first.select(*KEY)).join(crossing, ["next_fam", "next_within"]).select(*KEY, "crossing"), KEY, "left")
    return joined.withColumn(out, F.when(F.col("last"), F.col("crossing")).otherwise(F.col(out))).drop("crossing", "last")


def likeness(a: Column, b: Column) -> Column:
    slots = lambda x: F.transform(x, lambda h: F.substring_index(h, ":", 1))
    return (F.size(F.array_intersect(a, b)) / F.size(F.array_union(slots(a), slots(b)))).cast("double")


def fingerprint_documents(docs: DataFrame, least: float = LEAST, most: float = MOST, most_terms: int = 1_000_000) -> DataFrame:
    """doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited and near_next for every row."""
    words = written(lexicon(docs, least, most), "lexicon")
    held = words.count()
    if held > most_terms:
        raise ValueError(f"the band holds {held} terms, over {most_terms}: raise `least` or lower `most`")
    table, n = lookup_table(words, held + 1), held + 1
    base = in_families(docs.select("doc_id", text_of().alias("text")))
    printed = lambda df: with_prints(df, "text", "prints", table, n).select(*KEY, "doc_id", "tie", F.struct("text", "prints").alias("own"))
    rows = with_next(printed(base), written(printed(first_of_families(base)), "first"), "own", "next")
    length, half = F.length("own.text"), F.expr("length(own.text) div 2")
    rows = rows.select("doc_id", length.cast("long").alias("n_chars"), "own.prints", F.col("next.prints").alias("next_prints"), F.concat(F.left("own.text", length - half), F.left("next.text", half)).alias("edited"))
    rows = with_prints(rows.withColumn("edited_sha256", digest(F.col("edited"))), "edited", "edited_prints", table, n)
    shown = lambda c: F.array_join(c, ".")
    return rows.select("doc_id", "n_chars", "edited_sha256", shown("prints").alias("fingerprint"), shown("edited_prints").alias("edited_fingerprint"), likeness(F.col("prints"), F.col("edited_prints")).alias("near_edited"), likeness(F.col("prints"), F.col("next_prints")).alias("near_next"))


def oracle(least: float = LEAST, most: float = MOST) -> str:
    """The same rows in SQL."""
    split = r"list_distinct(regexp_split_to_array(lower({}), '[^\p{{L}}\p{{N}}]+'))"
    draws = " UNION ALL ".join(f"SELECT term, ('0x' || substr(md5(term), {1 + 3 * d}, 3))::INT % {m} AS v, {d * DRAWS} AS first FROM band" for d, m in enumerate(DENSITIES))
    return f"""
WITH base AS (SELECT doc_id, coalesce(text, '') AS text, row_number() OVER (ORDER BY doc_id NULLS LAST, md5(coalesce(text, ''))) AS r, count(*) OVER () AS n FROM documents),
counted AS (SELECT term, count(*) AS df FROM (SELECT unnest({split.format("text")}) AS term FROM base) GROUP BY term),
band AS (SELECT term FROM counted WHERE term <> '' AND df >= {least} * (SELECT count(*) FROM documents) AND df <= {most} * (SELECT count(*) FROM documents)),
lexicon AS (SELECT term, v + first AS s FROM ({draws}) WHERE v < {DRAWS}),
rows AS (SELECT a.doc_id, a.r, a.text, length(a.text) AS n_chars, left(a.text, length(a.text) - length(a.text) // 2) || left(b.text, length(a.text) // 2) AS edited,
  b.r AS next_r FROM base a JOIN base b ON b.r = a.r % a.n + 1),
kinds AS (SELECT r, 0 AS kind, text AS t FROM rows UNION ALL SELECT r, 1, edited FROM rows),
terms AS (SELECT r, kind, s, term FROM (SELECT r, kind, unnest({split.format("t")}) AS term FROM kinds) JOIN lexicon USING (term)),
pieces AS (SELECT r, kind, lpad(s::VARCHAR, 3, '0') AS s, lpad(s::VARCHAR, 3, '0') || string_agg(term, ' ' ORDER BY term) AS p FROM terms GROUP BY r, kind, s),
hashes AS (SELECT r, kind, s, s || ':' || substr(md5(p), 1, {HEXITS}) AS h FROM pieces
  UNION ALL SELECT r, kind, '*', '*:' || substr(md5(t), 1, {HEXITS}) FROM kinds k WHERE NOT EXISTS (SELECT 1 FROM terms x WHERE x.r = k.r AND x.kind = k.kind)),
prints AS (SELECT r, kind, string_agg(h, '.' ORDER BY s) AS f FROM hashes GROUP BY r, kind),
sets AS (SELECT r, kind, list(h) AS h, list(s) AS s FROM hashes GROUP BY r, kind)
SELECT w.doc_id, w.n_chars::BIGINT AS n_chars, sha256(w.edited) AS edited_sha256, p.f AS fingerprint, e.f AS edited_fingerprint,
  len(list_intersect(x.h, y.h))::DOUBLE / len(list_distinct(list_concat(x.s, y.s))) AS near_edited, len(list_intersect(x.h, z.h))::DOUBLE / len(list_distinct(list_concat(x.s, z.s))) AS near_next
FROM rows w JOIN prints p ON p.r = w.r AND p.kind = 0 JOIN prints e ON e.r = w.r AND e.kind = 1 JOIN sets x ON x.r = w.r AND x.kind = 0 JOIN sets y ON y.r = w.r AND y.kind = 1 JOIN sets z ON z.r = w.next_r AND z.kind = 0
"""
