"""Document fingerprints: signed-bit votes of weighted term hashes, block search.

Everything is DataFrame expressions; no Python runs on the executors.

A term is a pair of neighbouring lower-cased words (a lone word pairs with
nothing). Its weight is its length in code points, at most ``MAX_WEIGHT``: long
words are the rare ones, so they say more. Each term's 64-bit hash votes with
that weight on every bit of the fingerprint.

The votes of two bits share one 64-bit sum (32 bits each), so a fingerprint
takes 32 sums rather than 64. A lane holds 2**31 / ``MAX_WEIGHT`` terms, more
than a Spark string can.
"""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from spangraph.llm.common import id_bucket, settle, small, whole_text

#: Largest weight of a term.
MAX_WEIGHT = 15
BITS = 64
#: One vote in each of the two 32-bit lanes of a sum.
LANES = (1 << 32) + 1


def term_pairs(text: Column) -> Column:
    """Array of structs (first, second) of neighbouring lower-cased words."""
    words = F.array_remove(F.split(F.regexp_replace(F.lower(text), r"\s", " "), " "), "")
    return F.arrays_zip(words.alias("first"), F.slice(words, F.lit(2), F.greatest(F.size(words), F.lit(1))).alias("second"))


def vote(rows: DataFrame, keys: list[str]) -> DataFrame:
    """``keys`` plus ``fingerprint``: the signed bit votes of hashes ``h`` (long) of weight ``w``.

    A bit is 1 if the weights that set it are over half of the total.
    """
    half = BITS // 2
    votes = rows.groupBy(*keys).agg(
        F.sum("w").alias("total"),
        *(F.sum(F.col("w") * F.shiftrightunsigned("h", k).bitwiseAND(F.lit(LANES))).alias(f"v{k}") for k in range(half)),
    )
    low = F.lit((1 << 32) - 1)
    one, none = F.lit(1).cast("long"), F.lit(0).cast("long")
    value = none
    for k in range(half):
        value = value.bitwiseOR(F.when(F.col(f"v{k}").bitwiseAND(low) * 2 > F.col("total"), F.shiftleft(one, k)).otherwise(none))
        value = value.bitwiseOR(F.when(F.shiftrightunsigned(f"v{k}", 32) * 2 > F.col("total"), F.shiftleft(one, k + half)).otherwise(none))
    return votes.select(*keys, value.alias("fingerprint"))


def with_votes(df: DataFrame, keys: list[str], text: str) -> DataFrame:
    """``keys`` plus column ``fingerprint`` (long) of each row's text.

    ``keys`` must tell the rows apart. Texts without words get fingerprint 0.
    """
    rows = df.select(*keys, F.explode_outer(term_pairs(F.col(text))).alias("term"))
    first, second = F.col("term.first"), F.col("term.second")
    weight = F.least(F.length(first) + F.coalesce(F.length(second), F.lit(0)), F.lit(MAX_WEIGHT))
    return vote(rows.select(*keys, F.xxhash64(first, second).alias("h"), F.coalesce(weight, F.lit(0)).cast("long").alias("w")), keys)


def as_hex(col: str) -> Column:
    """16 lower-case hex digits of a long."""
    return F.lower(F.lpad(F.hex(F.col(col)), 16, "0"))


def hex_long(col: str, start: int) -> Column:
    """The long whose 16 hex digits begin at ``start`` of a hex string."""
    part = lambda at: F.conv(F.substring(col, at + 1, 8), 16, 10).cast("long")
    return F.shiftleft(part(start), 32).bitwiseOR(part(start + 8))


def likeness(a: Column, b: Column) -> Column:
    """Share of equal bits of two fingerprints, 0 to 1."""
    return F.lit(1.0) - F.bit_count(a.bitwiseXOR(b)) / F.lit(float(BITS))


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, fingerprint long) of each row; null texts read as empty.

    Repeated rows (same id and text) give one row; extra columns are ignored.
    """
    rows = docs.select(F.col(id_col).alias("id"), whole_text(text_col).alias("body"))
    rows = rows.withColumn("body_key", F.xxhash64("body"))
    return with_votes(rows, ["id", "body_key"], "body").select(F.col("id").alias(id_col), "fingerprint")


def block_keys(col: str, radius: int) -> Column:
    """Keys of the permuted block tables for a Hamming radius, one whole block each.

    The bits are cut into ``radius + 1`` blocks. Two fingerprints within the
    radius differ in at most ``radius`` blocks, so one block at least is equal:
    each table is keyed by its block, with the table's number in front.
    """
    return permuted_keys(col, radius, radius + 1)


def permuted_keys(col: str, radius: int, blocks: int) -> Column:
    """Array of structs (table, block): the equal bits that each permuted table sorts by.

    Of ``blocks`` blocks, two fingerprints within the radius agree in all but
    ``radius``; so there is a table for each choice of the others, keyed by the
    bits of its choice. More blocks make more tables, but longer keys, under
    which far fewer fingerprints meet.
    """
    edges = [i * BITS // blocks for i in range(blocks + 1)]
    tables = []
    for number, choice in enumerate(combinations(range(blocks), blocks - radius)):
        mask = sum(((1 << edges[k + 1]) - (1 << edges[k])) for k in choice)
        signed = mask - (1 << BITS) if mask >> (BITS - 1) else mask
        tables.append(F.struct(F.lit(number).alias("table"), F.col(col).bitwiseAND(F.lit(signed).cast("long")).alias("block")))
    return F.array(*tables)


def within_radius(queries: DataFrame, corpus: DataFrame, radius: int = 3, blocks: int | None = None) -> DataFrame:
    """All (query_fingerprint, fingerprint, distance) at most ``radius`` bits apart.

    Both inputs have column ``fingerprint``. Fingerprints are made distinct
    first, so copies never multiply; a pair is reported from the lowest table in
    which it meets, so none is reported twice. Null fingerprints match nothing.
    With twice as many ``blocks`` as the radius, as by default, keys have 32 bits.
    """
    if not 0 <= radius < BITS:
        raise ValueError("radius must be from 0 to 63")
    blocks = blocks or (2 * radius if 2 <= radius <= 4 else radius + 1)
    keys = lambda name: permuted_keys(name, radius, blocks)
    tables = lambda df, name: df.select(F.col("fingerprint").alias(name)).where(F.col(name).isNotNull()).distinct().select(name, F.explode(keys(name)).alias("at")).select(name, "at.table", "at.block")
    met = tables(queries, "query_fingerprint").join(tables(corpus, "fingerprint"), ["table", "block"])
    met = met.withColumn("distance", F.bit_count(F.col("query_fingerprint").bitwiseXOR(F.col("fingerprint")))).where(F.col("distance") <= radius)
    first = F.array_min(F.filter(F.zip_with(keys("query_fingerprint"), keys("fingerprint"), lambda a, b: F.when(a["block"] == b["block"], a["table"])), lambda x: x.isNotNull()))
    return met.where(F.col("table") == first).select("query_fingerprint", "fingerprint", "distance")


def neighbours_within(docs: DataFrame, radius: int = 3, one_in: int = 20, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, fingerprint, n_within, nearest_other) of each document whose id is divisible by ``one_in``.

    ``n_within`` counts the documents, itself included, whose fingerprints are at
    most ``radius`` bits away, over all of ``docs``; ``nearest_other`` is the
    least distance of another fingerprint, null if there is none so near. Null
    ids ask for nothing, but are found. An empty table gives no rows.
    """
    prints = settle(fingerprints(docs, id_col, text_col), "prints")
    counts = prints.groupBy("fingerprint").agg(F.count("*").alias("n"))
    asked = prints.where(F.col(id_col).isNotNull() & (F.col(id_col) % one_in == 0))
    near = within_radius(asked, counts, radius).join(counts, "fingerprint")
    near = near.groupBy(F.col("query_fingerprint").alias("fingerprint")).agg(F.sum("n").alias("n_within"), F.min(F.when(F.col("distance") > 0, F.col("distance"))).cast("int").alias("nearest_other"))
    return asked.join(near, "fingerprint").select(id_col, as_hex("fingerprint").alias("fingerprint"), "n_within", "nearest_other")


def _before(heads: DataFrame) -> DataFrame:
    """(own, to, head): for each bucket the one before it; the last comes before the first.

    Buckets are dealt by ranges, and of each range only its ends are gathered.
    """
    heads = settle(heads.repartitionByRange("bucket").withColumn("part", F.spark_partition_id()), "heads")
    ends = heads.groupBy("part").agg(F.max("bucket").alias("last"))
    over = Window.orderBy("part")  # a row per range
    ends = ends.select("part", F.coalesce(F.lag("last").over(over), F.last("last").over(over.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))).alias("wrap"))
    inside = Window.partitionBy("part").orderBy("bucket")
    return heads.join(F.broadcast(ends), "part").select(F.col("bucket").alias("own"), F.coalesce(F.lag("bucket").over(inside), F.col("wrap")).alias("to"), "head")


def edited_fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Fingerprints of each text, of an edited copy, and of the next text.

    The edited copy has the last quarter of the code points replaced by as many
    from the start of the next text (ascending id; after the last comes the
    first). Returns id, n_chars, edited_sha256, fingerprint, edited_fingerprint,
    near_edited, near_next.

    Null texts are empty texts. Null ids come first, by the hash of their texts.
    Rows with one id are taken in the order of their texts, and each gives a row.
    An empty table gives no rows. Other columns are ignored.

    Neighbours are found inside buckets of consecutive ids (null ids: of hashes).
    The first row of each bucket is added to the bucket before it, marked as a
    guest, so no window spans the table. Which bucket comes before is found by
    ranges, so ids may be as sparse as they like.
    """
    rows = docs.select(F.col(id_col).cast("long").alias("id"), whole_text(text_col).alias("body"))
    rows = rows.withColumn("turn", F.when(F.col("id").isNull(), F.xxhash64("body")))
    unnamed = F.lit(-(1 << 62)).cast("long") + F.shiftright("turn", 44)
    rows = rows.withColumn("bucket", F.coalesce(id_bucket("id"), unnamed))
    heads = _before(rows.groupBy("bucket").agg(F.min(F.struct("id", "turn")).alias("head")))
    guests = rows.join(small(heads, heads.count()), (F.col("bucket") == F.col("own")) & F.struct("id", "turn").eqNullSafe(F.col("head")))
    rows = rows.select("bucket", F.lit(0).alias("guest"), "id", "turn", "body").unionByName(guests.select(F.col("to").alias("bucket"), F.lit(1).alias("guest"), "id", "turn", "body"))
    order = Window.partitionBy("bucket").orderBy("guest", "id", "turn", "body")
    rows = rows.withColumn("n_chars", F.length("body").cast("long"))
    rows = rows.select("*", F.row_number().over(order).alias("place"), F.lead("body", 1, "").over(order).alias("after"))
    cut = F.floor(F.col("n_chars") / 4).cast("int")
    rows = rows.withColumn("edited", F.concat(F.expr("substring(body, 1, cast(n_chars - n_chars div 4 as int))"), F.when(cut > 0, F.substring("after", F.lit(1), cut)).otherwise(F.lit(""))))
    digest = [f"d{i}" for i in range(4)]  # as longs: keys of fixed width hash faster
    kept = ["bucket", "guest", "place", "id", "n_chars", *digest]
    rows = rows.withColumn("sha", F.sha2("edited", 256))
    rows = rows.select(*kept[:5], *(hex_long("sha", 16 * i).alias(c) for i, c in enumerate(digest)), F.explode(F.array(F.struct(F.lit(0).alias("side"), F.col("body").alias("t")), F.struct(F.lit(1).alias("side"), F.col("edited").alias("t")))).alias("v"))
    rows = rows.select(*kept, F.col("v.side").alias("side"), F.col("v.t").alias("t")).where((F.col("guest") == 0) | (F.col("side") == 0))
    both = with_votes(rows, [*kept, "side"], "t")
    both = both.groupBy(*kept).agg(F.max(F.when(F.col("side") == 0, F.col("fingerprint"))).alias("own"), F.max(F.when(F.col("side") == 1, F.col("fingerprint"))).alias("edit"))
    both = both.withColumn("next", F.lead("own").over(Window.partitionBy("bucket").orderBy("place"))).where("guest = 0")
    return both.select(
        F.col("id").alias(id_col), "n_chars", F.concat(*(as_hex(c) for c in digest)).alias("edited_sha256"),
        as_hex("own").alias("fingerprint"), as_hex("edit").alias("edited_fingerprint"),
        likeness(F.col("own"), F.col("edit")).alias("near_edited"), likeness(F.col("own"), F.col("next")).alias("near_next"),
    )
