"""Document fingerprints: a homomorphic multiset hash over paragraphs, with DataFrame functions only.

A paragraph (a piece between line feeds) is hashed to a wide vector of two parts, and a text's
fingerprint is the sum of the vectors of its paragraphs, lane by lane:

* equality lanes: 32 lanes modulo 2^32, expanded from the paragraph's SHA-256. Texts with the same
  multiset of paragraphs have equal lanes, in whatever order.
* likeness lanes: 252 counters modulo 2^21, three in a word, and a count. A paragraph adds, for each of
  its three-word runs, the bits of four 64-bit hashes. Read as signs they are a random projection of the
  multiset of runs, so the cosine of two fingerprints estimates the cosine of the two multisets, with a
  deviation near 1 / sqrt(252). A counter's surplus of ones is read right up to 2^20, so always for
  texts below a million words, and beyond that unless one run makes up most of the text.

All lanes are sums modulo a power of two, so paragraphs can be inserted into a stored fingerprint or
deleted from it without the text (:func:`revised`).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .shared import unused

EQUAL_HASHES, RUN_HASHES, FIELDS, RUN_WORDS = 16, 4, 21, 3
#: Bits of an equality lane, and the places of the counters in a word.
_LOW, _PLACES = (1 << 32) - 1, (0, FIELDS, 2 * FIELDS)
_ONES, _COUNTER = sum(1 << k for k in _PLACES), (1 << FIELDS) - 1
#: Runs of a text that are summed at once, so that no counter spills into its neighbour.
CHUNK_BITS = 20
#: Most ranges of ids that the texts are dealt by, and documents that a range is meant to hold at the least.
RANGES, RANGE_ROWS = 1 << 14, 48


def paragraphs(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n")


def equality_lanes(text: Column) -> Column:
    """32 sums modulo 2^32 as an array of longs."""
    prints = F.transform(paragraphs(text), lambda p: F.sha2(p, 256))
    both = F.transform(F.array(prints), lambda ds: F.transform(F.sequence(F.lit(0), F.lit(2 * EQUAL_HASHES - 1)), lambda i: F.aggregate(ds, F.lit(0).cast("long"), lambda acc, d: (acc + F.shiftrightunsigned(F.xxhash64(d, i), 32)).bitwiseAND(F.lit(_LOW)))))
    return F.element_at(both, 1)


def run_hashes(text: Column) -> Column:
    """A 64-bit hash for each run of words inside a paragraph; the last runs of a paragraph are shorter."""
    words = F.transform(paragraphs(text), lambda p: F.split(F.trim(p), " +"))
    return F.flatten(F.transform(words, lambda w: F.transform(w, lambda x, i: F.xxhash64(x, *(F.get(w, i + k) for k in range(1, RUN_WORDS))))))


def _lane_sums() -> list[Column]:
    hashes = [F.col("run"), *(F.xxhash64("run", F.lit(k)) for k in range(1, RUN_HASHES))]
    return [F.coalesce(F.sum(F.shiftrightunsigned(h, j).bitwiseAND(F.lit(_ONES))), F.lit(0).cast("long")).alias(f"s{k}_{j}") for k, h in enumerate(hashes) for j in range(FIELDS)]


def sketched(texts: DataFrame, keys: list[str], text: str) -> DataFrame:
    """``keys, lanes``: the likeness part for each row, the number of runs first; ``keys`` tell the rows apart."""
    runs = texts.select(*keys, F.posexplode_outer(run_hashes(F.col(text))).alias("at_run", "run"))
    sums = runs.groupBy(*keys, F.shiftright(F.coalesce("at_run", F.lit(0)), CHUNK_BITS).alias("chunk")).agg(F.count("run").alias("runs"), *_lane_sums())
    names = [f"s{k}_{j}" for k in range(RUN_HASHES) for j in range(FIELDS)]
    chunks = sums.select(*keys, F.array("runs", *names).alias("lanes")).groupBy(*keys).agg(F.collect_list("lanes").alias("parts"))
    nothing = F.array_repeat(F.lit(0).cast("long"), 1 + len(names))
    return chunks.select(*keys, F.aggregate("parts", nothing, lambda a, b: combined(a, b)).alias("lanes"))


def signed(lanes: Column) -> Column:
    """Each counter's ones less its zeros, as doubles."""
    n, half = F.get(lanes, 0), 1 << (FIELDS - 1)
    packed = F.slice(lanes, 2, RUN_HASHES * FIELDS)

    def at_place(at: int) -> Column:
        counter = lambda x: F.shiftrightunsigned(x, at).bitwiseAND(F.lit(_COUNTER))
        return F.transform(packed, lambda x: ((counter(x) * 2 - n + half).bitwiseAND(F.lit(_COUNTER)) - half).cast("double"))

    return F.concat(*map(at_place, _PLACES))


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda acc, x: acc + x)


def combined(a: Column, b: Column, sign: int = 1) -> Column:
    """The likeness part of both texts' paragraphs (``sign`` 1), or of the first without the second's (-1)."""

    def lane(x: Column, y: Column) -> Column:
        fields = [F.lit(_COUNTER << at) for at in _PLACES]
        parts = [(x.bitwiseAND(m) + y.bitwiseAND(m) * sign).bitwiseAND(m) for m in fields]
        return parts[0].bitwiseOR(parts[1]).bitwiseOR(parts[2])

    packed = F.zip_with(F.slice(a, 2, RUN_HASHES * FIELDS), F.slice(b, 2, RUN_HASHES * FIELDS), lane)
    return F.concat(F.array(F.get(a, 0) + F.get(b, 0) * sign), packed)


def combined_equality(a: Column, b: Column, sign: int = 1) -> Column:
    """The same for the equality part."""
    return F.zip_with(a, b, lambda x, y: (x + y * sign).bitwiseAND(F.lit(_LOW)))


def packed_equality(equal: Column) -> Column:
    """The equality lanes as 128 bytes."""
    return F.unhex(F.array_join(F.transform(equal, lambda x: F.lpad(F.hex(x), 8, "0")), ""))


def printed(equal: Column, lanes: Column) -> Column:
    """Fixed-width lower-case hexadecimal digits of all lanes, the equality part (in bytes) first."""
    return F.lower(F.concat(F.hex(equal), F.array_join(F.transform(lanes, lambda x: F.lpad(F.hex(x), 16, "0")), "")))


def parsed(print_: Column) -> tuple[Column, Column]:
    """The equality lanes and the likeness part of a printed fingerprint."""
    number = lambda start, width: F.conv(F.substring(print_, start, F.lit(width)), 16, -10).cast("long")
    equal = F.transform(F.sequence(F.lit(0), F.lit(2 * EQUAL_HASHES - 1)), lambda i: number(i * 8 + 1, 8))
    lanes = F.transform(F.sequence(F.lit(0), F.lit(RUN_HASHES * FIELDS)), lambda i: number(i * 16 + 16 * EQUAL_HASHES + 1, 16))
    return equal, lanes


def fingerprints(texts: DataFrame, keys: list[str], text_col: str = "text") -> DataFrame:
    """``keys, fingerprint`` of each row's text; ``keys`` tell the rows apart. Null counts as empty."""
    text, equal, lanes = unused(keys, "text", "equal", "lanes")
    base = texts.select(*keys, F.coalesce(F.col(text_col), F.lit("")).alias(text))
    rows = base.withColumn(equal, packed_equality(equality_lanes(F.col(text))))
    sums = sketched(rows, [*keys, equal], text).withColumnRenamed("lanes", lanes)
    return sums.select(*keys, printed(F.col(equal), F.col(lanes)).alias("fingerprint"))


def revised(stored: DataFrame, id_col: str = "doc_id", print_col: str = "fingerprint", removed_col: str = "removed", added_col: str = "added") -> DataFrame:
    """``id, fingerprint``: stored fingerprints after paragraphs were deleted and inserted, without the texts.

    ``removed`` and ``added`` hold whole paragraphs, with line feeds between them; null means none, an
    empty string is an empty paragraph. The result is that of the changed text. Ids tell the rows apart;
    a null fingerprint stays null.
    """
    rows = stored.select(F.col(id_col).alias("id"), F.col(print_col).alias("print"), F.col(removed_col).alias("gone"), F.col(added_col).alias("new"))
    out = rows.select("id", "print")
    for sign, name in ((-1, "gone"), (1, "new")):
        change = fingerprints(rows.where(F.col(name).isNotNull()).select("id", name), ["id"], name).withColumnRenamed("fingerprint", "change")
        (equal, lanes), (equal2, lanes2) = parsed(F.col("print")), parsed(F.col("change"))
        both = printed(packed_equality(combined_equality(equal, equal2, sign)), combined(lanes, lanes2, sign))
        out = out.join(change, "id", "left").select("id", F.when(F.col("change").isNull(), F.col("print")).otherwise(both).alias("print"))
    return out.select(F.col("id").alias(id_col), F.col("print").alias("fingerprint"))


def likeness(equal: Column, lanes: Column, other_equal: Column, other_lanes: Column) -> Column:
    """1 for equal fingerprints, else the cosine of the likeness parts, at least 0."""
    a, b = signed(lanes), signed(other_lanes)
    cosine = F.try_divide(dot(a, b), F.sqrt(dot(a, a)) * F.sqrt(dot(b, b)))
    return F.when((equal == other_equal) & (lanes == other_lanes), 1.0).otherwise(F.greatest(F.lit(0.0), F.least(F.lit(1.0), F.coalesce(cosine, F.lit(0.0)))))


def ranged(ids: DataFrame, id_: str, rows: int) -> Column:
    """The number of an id's range, of ranges that hold about as many rows each, wherever the ids lie."""
    parts = min(RANGES, max(1, rows // RANGE_ROWS))
    if parts < 2:
        return F.lit(0)
    shares = [k / parts for k in range(1, parts)]
    edges = sorted(set(ids.agg(F.percentile_approx(id_, shares, 4 * parts + 10000)).first()[0] or []))
    wide = max(1, int(len(edges) ** 0.5))
    blocks = [edges[k : k + wide] for k in range(0, len(edges), wide)]
    arrays = F.lit(0) if not blocks else F.array(*(F.array(*map(F.lit, b)) for b in blocks))
    if not blocks:
        return arrays
    # the block whose first edge is the last one at or below the id, then the place inside the block
    at = F.size(F.filter(F.array(*(F.lit(b[0]) for b in blocks)), lambda e: e <= F.col(id_)))
    inside = F.size(F.filter(F.get(arrays, at - 1), lambda e: e <= F.col(id_)))
    return F.when(F.col(id_).isNull(), F.lit(0)).when(at == 0, F.lit(0)).otherwise((at - 1) * wide + inside)


def edited_fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Fingerprints of every text and of its edited text, with the likeness to that and to the next document.

    The edited text keeps the first half of the code points (the greater half if odd) and takes as many
    as it lost, or all, from the start of the next document by descending id; after the last comes the
    first. A null text counts as empty. Rows with equal ids follow each other by text. Rows with a null
    id have no next document: their edited text is the first half alone and ``near_next`` is null. A
    table of one row is its own next document. An empty table gives an empty table.

    Texts are shuffled once, by ranges of ids that hold about as many rows each. The first document of
    the range below comes along as an extra row, so that no window looks over a border; there are at most
    ``RANGES`` ranges. Other columns are ignored.
    """
    base = docs.select(F.col(id_col).cast("long").alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    n = base.agg(F.count("id")).first()[0]
    salt = F.when(F.col("id").isNull(), F.pmod(F.xxhash64("text"), F.lit(4096))).otherwise(F.lit(0).cast("long"))
    rows = base.withColumn("range", ranged(base.select("id"), "id", n)).withColumn("salt", salt)
    heads = rows.where("id is not null").groupBy("range").agg(F.max("id").alias("head"))
    below = F.lead("head").over(Window.orderBy(F.desc("range")))
    ghosts = heads.select(F.col("range").alias("to"), F.coalesce(below, F.max("head").over(Window.orderBy(F.desc("range")))).alias("id"))
    extra = base.join(F.broadcast(ghosts), "id").select("id", "text", F.col("to").alias("range"), F.lit(0).cast("long").alias("salt"))
    # of rows that share the head's id the first by text is meant
    first = F.row_number().over(Window.partitionBy("range").orderBy("text"))
    extra = extra.withColumn("turn", first).where("turn = 1")
    spread = rows.select("id", "text", "range", "salt", F.lit(False).alias("ghost")).union(extra.select("id", "text", "range", "salt", F.lit(True).alias("ghost")))
    order_by = Window.partitionBy("range", "salt").orderBy("ghost", F.col("id").desc_nulls_last(), "text")
    after = F.when(F.col("id").isNull(), F.lit("")).otherwise(F.coalesce(F.lead("text").over(order_by), F.lit("")))
    half = F.floor(F.col("n") / 2).cast("int")
    joined = spread.select("*", F.row_number().over(order_by).alias("at"), after.alias("after"), F.char_length("text").cast("long").alias("n"))
    joined = joined.withColumn("edited", F.concat(F.substring(F.col("text"), F.lit(1), F.col("n").cast("int") - half), F.substring(F.col("after"), F.lit(1), half)))
    piece = lambda which, text: F.struct(F.lit(which).alias("which"), text.alias("text"))
    two = joined.select("range", "salt", "ghost", "at", "id", "n", F.explode(F.when(F.col("ghost"), F.array(piece(0, F.col("text")))).otherwise(F.array(piece(0, F.col("text")), piece(1, F.col("edited"))))).alias("p"))
    two = two.select("range", "salt", "ghost", "at", "id", "n", "p.which", F.when(F.col("p.which") == 1, F.unhex(F.sha2("p.text", 256))).alias("sha"), packed_equality(equality_lanes(F.col("p.text"))).alias("equal"), F.col("p.text").alias("text"))
    sums = sketched(two, ["range", "salt", "at", "which", "ghost", "id", "n", "sha", "equal"], "text")
    w = Window.partitionBy("range", "salt").orderBy("at", "which")
    ahead = [F.lead(c, k).over(w).alias(f"{name}_{c}") for name, k in (("edited", 1), ("next", 2)) for c in ("equal", "lanes", "sha") if (name, c) != ("next", "sha")]
    met = sums.select("*", *ahead).where("which = 0 and not ghost")
    near = lambda name: likeness(F.col("equal"), F.col("lanes"), F.col(f"{name}_equal"), F.col(f"{name}_lanes"))
    return met.select(
        F.col("id").alias("doc_id"), F.col("n").alias("n_chars"), F.lower(F.hex("edited_sha")).alias("edited_sha256"),
        printed(F.col("equal"), F.col("lanes")).alias("fingerprint"), printed(F.col("edited_equal"), F.col("edited_lanes")).alias("edited_fingerprint"),
        near("edited").alias("near_edited"), F.when(F.col("id").isNotNull(), near("next")).alias("near_next"),
    )
