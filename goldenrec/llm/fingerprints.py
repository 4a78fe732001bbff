"""Document fingerprints by I-Match with randomised lexica, in DataFrame operations alone.

The lexicon holds the terms whose document frequency lies in a band: neither so common that they tell nothing nor so rare
that an edit adds or removes them. A document's distinct lexicon terms are sorted and hashed once for each of several
randomised subsets of the lexicon, and the fingerprint is the list of these hashes, with that of all terms in front. Subsets
keep different shares of the lexicon, so that for texts of any length some subsets hold about one of their terms: two texts
agree there with the probability that a term of either is a term of both. Likeness is the agreement at the share that shows
most of it.

Frequencies are counted over all documents by partial aggregation. A band that starts at a share ``low`` of all documents
has at most (mean distinct terms) / ``low`` terms however large the corpus, so the lexicon is small enough to travel with
the plan, as a cuckoo table: a term is in it if and only if it stands in one of two places, a look-up without a join. Plans
name the table as a subquery and hold the draws as one loop, so their descriptions stay short on the driver.
"""

from __future__ import annotations

from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from goldenrec.llm.common import fresh, table

#: The band of document frequencies as shares of all documents, and the least documents a lexicon term has.
LOW, HIGH, LEAST = 0.004, 0.25, 2
#: Draws of subsets; each has one of each share of the lexicon, by these negated binary logarithms.
DRAWS, SHARES = 18, (1, 3, 5, 7, 9)
#: Draws that the bits of one hash of a term give, and the bits of each.
DRAWS_A_HASH, DRAW_BITS = 6, 10
#: The hashes of a fingerprint: all terms, the whole lexicon, the subsets.
SUBSETS = 2 + DRAWS * len(SHARES)
#: Most terms of a lexicon; the band keeps it far below.
LEXICON = 2_000_000
#: Ids are cut at so many quantiles, and between them evenly, into ranges of about so many rows; so many ranges are linked at a time.
QUANTILES, RANGE_ROWS, LINKED = 128, 1000, 1000
#: Hex digits of a subset's hash in the fingerprint.
HEX = 6


def terms(text: Column) -> Column:
    """Hashes of the distinct terms: lower-case runs of anything but blanks and ASCII punctuation."""
    words = F.split(F.lower(F.coalesce(text, F.lit(""))), r"[\s\p{Punct}]+")
    return F.array_remove(F.array_distinct(F.transform(words, lambda w: F.xxhash64(w))), F.xxhash64(F.lit("")))


def frequencies(docs: DataFrame, text: str = "text") -> DataFrame:
    """(term, df) over all documents."""
    return docs.select(F.explode(terms(F.col(text))).alias("term")).groupBy("term").agg(F.count(F.lit(1)).alias("df"))


@dataclass(frozen=True)
class Lexicon:
    """A cuckoo table of term hashes: a term stands in its first or second place, other places hold ``empty``, which is no term."""

    table: tuple[int, ...]
    empty: int

    @property
    def terms(self) -> set[int]:
        return set(self.table) - {self.empty}

    def holds(self, term: Column, table: Column) -> Column:
        first, second = (F.get(table, F.pmod(h, F.lit(len(self.table))).cast("int")) for h in (term, F.shiftright(term, 20)))
        return (first == term) | (second == term)

    def column(self, spark: SparkSession | None = None) -> Column:
        """The table, as a subquery: a literal would be written out for each of its uses whenever Spark describes a plan."""
        rows = pa.table({"table": pa.array([self.table], pa.list_(pa.int64()))})
        return (spark or SparkSession.active()).createDataFrame(rows).scalar()


def cuckoo(found: list[int]) -> Lexicon:
    """The table of distinct ``found``, more than twice as large; it doubles when a term finds no place."""
    empty = next(x for x in range(len(found) + 1) if x not in set(found))
    size = 1 << max(4, (2 * len(found)).bit_length())
    while True:
        table = [empty] * size
        for term in found:
            at = term % size
            for _ in range(500):
                term, table[at] = table[at], term
                if term == empty:
                    break
                at = (term >> 20) % size if at == term % size else term % size
            else:
                break
        else:
            return Lexicon(tuple(table), empty)
        size *= 2


def lexicon(docs: DataFrame, low: float = LOW, high: float = HIGH, text: str = "text") -> Lexicon:
    """The band's terms: at most (mean distinct terms) / ``low``, so what reaches the driver does not grow with the corpus.

    Null texts count as documents without terms; repeated rows count each; an empty table has an empty lexicon.
    """
    n = docs.count()
    band = frequencies(docs, text).where((F.col("df") >= F.lit(max(LEAST, low * n))) & (F.col("df") <= F.lit(high * n)))
    found = sorted(r["term"] for r in band.select("term").limit(LEXICON + 1).collect())
    if len(found) > LEXICON:
        raise ValueError(f"over {LEXICON} terms lie in the band from {low} to {high}")
    return cuckoo(found)


def fingerprint_array(text: Column, words: Lexicon, table: Column) -> Column:
    """A hash of all terms, of those in the lexicon, and of those in each subset; null where there are none. ``table`` is a
    column that holds the lexicon's."""
    # one-element arrays give each step a name, so that it is evaluated once
    named = lambda c, f: F.transform(F.array(c), f)[0]
    banded = lambda every, held: named(F.sort_array(F.filter(every, lambda t: words.holds(t, held))), lambda own: F.concat(F.array(_hash(every), _hash(own)), _drawn(own)))
    return named(table, lambda held: named(F.sort_array(terms(text)), lambda every: banded(every, held)))


def _drawn(own: Column) -> Column:
    """The draws' hashes: the first draws by bits of the terms, the next by bits of the terms' hashes."""
    hashed = [F.sort_array(F.transform(own, lambda t: F.xxhash64(F.lit(family), t))) for family in range(1, -(-DRAWS // DRAWS_A_HASH))]  # noqa: B023
    bits = F.array(*[F.lit(k * DRAW_BITS) for k in range(DRAWS_A_HASH)])
    every = F.flatten(F.transform(F.array(own, *hashed), lambda drawn: F.flatten(F.transform(bits, lambda bit: _draw(drawn, bit)))))
    return F.slice(every, 1, DRAWS * len(SHARES))


def _hash(kept: Column) -> Column:
    return F.when(F.size(kept) > 0, F.xxhash64(kept))


def _draw(own: Column, bit: Column) -> Column:
    """Hashes of the sorted terms in the subsets of the draw from ``bit`` on: a term is in those of its shares whose low bits
    of the draw's are all clear. The largest subset is filtered first, the smaller ones lie within it."""

    def step(kept: Column, shares: tuple[int, ...]) -> Column:
        clear = lambda t: F.call_function("shiftright", t, bit).bitwiseAND(F.lit((1 << shares[0]) - 1)) == 0
        more = (lambda b: F.concat(F.array(_hash(b)), step(b, shares[1:]))) if shares[1:] else (lambda b: F.array(_hash(b)))
        return F.transform(F.array(F.filter(kept, clear)), more)[0]

    return step(own, SHARES)


def as_string(prints: Column) -> Column:
    """``HEX`` hex digits a subset, dashes for an empty one."""
    return F.concat_ws("", F.transform(prints, lambda h: F.coalesce(F.substring(F.lpad(F.lower(F.hex(h)), 16, "0"), 1, HEX), F.lit("-" * HEX))))


def likeness(a: Column, b: Column) -> Column:
    """The greatest agreement of any share: equal hashes over one more than the draws in which the share's subsets hold terms
    of either text. 1 for equal fingerprints, also of empty texts."""
    none, levels = "-" * HEX, len(SHARES)
    each = F.sequence(F.lit(0), F.lit(SUBSETS - 3))
    piece = lambda c, k: F.substring(c, (k + 2) * HEX + 1, F.lit(HEX))
    # 0: held by neither, 1: differ, 2: equal
    state = F.transform(each, lambda k: F.transform(F.array(F.struct(piece(a, k).alias("x"), piece(b, k).alias("y"))), lambda p: F.when(p["x"] != p["y"], 1).when(p["x"] == none, 0).otherwise(2))[0])

    def best(s: Column) -> Column:
        shares = []
        for level in range(levels):
            own = F.filter(s, lambda x, i: (i % levels == level) & (x > 0))  # noqa: B023
            shares.append(F.transform(F.array(own), lambda o: F.size(F.filter(o, lambda x: x == 2)) / (F.size(o) + 1))[0])
        return F.greatest(*shares)

    return F.when(a == b, 1.0).otherwise(F.transform(F.array(state), best)[0]).cast("double")


def _printed(docs: DataFrame, words: Lexicon, text: str, name: str) -> DataFrame:
    """``docs`` with the fingerprint of ``text`` as ``name``. Spark's analyser takes no subquery in a higher-order function, so
    the table is a column of its own first. It is used once: where the optimiser merges the two projections, the subquery
    stands in its place; where it keeps them apart (for edited texts), a row holds a copy of the table between them, no further."""
    held = fresh(docs.columns, "table")[0]
    return docs.withColumn(held, words.column(docs.sparkSession)).withColumn(name, as_string(fingerprint_array(F.col(text), words, F.col(held)))).drop(held)


def fingerprint(docs: DataFrame, words: Lexicon | None = None, text: str = "text") -> DataFrame:
    """``docs`` with ``fingerprint`` (an underscore more if taken). Null texts are empty; texts without terms have all subsets empty;
    equal texts have equal fingerprints, so repeated rows agree. Without ``words`` the lexicon is that of ``docs``."""
    words = lexicon(docs, text=text) if words is None else words
    return _printed(docs, words, text, fresh(docs.columns, "fingerprint")[0])


def _ranged(docs: DataFrame) -> DataFrame:
    """``docs`` with ``range``: smaller for larger doc_id, of about ``RANGE_ROWS`` rows; null ids follow, dealt by text."""
    head = docs.agg(F.percentile_approx("doc_id", [i / QUANTILES for i in range(QUANTILES + 1)], 10_000).alias("c"), F.count(F.lit(1)).alias("n")).first()
    cuts, fine = sorted(set(head["c"] or [0])), max(1, -(-head["n"] // (QUANTILES * RANGE_ROWS)))
    bounds = F.array(*[F.lit(int(c)) for c in cuts])
    at = F.greatest(F.size(F.filter(bounds, lambda c: c <= F.col("doc_id"))), F.lit(1))  # the quantile's number, from 1
    low, high = F.element_at(bounds, at), F.element_at(bounds, F.least(at + 1, F.lit(len(cuts))))
    part = F.when(high > low, F.floor((F.col("doc_id") - low).cast("double") / (high - low).cast("double") * fine)).otherwise(0)
    place = (at * fine + F.least(F.greatest(part, F.lit(0)), F.lit(fine - 1))).cast("long")
    last = len(cuts) * fine + fine
    return docs.withColumn("range", F.when(F.col("doc_id").isNull(), F.lit(last) + F.pmod(F.xxhash64("text"), F.lit(QUANTILES * fine))).otherwise(F.lit(last) - place))


def _following(ranges: DataFrame) -> DataFrame:
    """(range, before): each of the distinct ``ranges`` with the one whose successor it is; the first succeeds the last.

    Blocks of ranges are linked by themselves; only the blocks' first and last ranges, one row in ``LINKED`` times
    ``RANGE_ROWS`` documents, meet in one window.
    """
    block = F.floor(F.col("range") / LINKED)
    inner = ranges.withColumns({"block": block, "before": F.lag("range").over(Window.partitionBy(block).orderBy("range"))})
    ends = ranges.groupBy(block.alias("block")).agg(F.min("range").alias("range"), F.max("range").alias("last"))
    across = Window.orderBy("block")
    firsts = ends.select("range", F.coalesce(F.lag("last").over(across), F.max("last").over(Window.partitionBy())).alias("before"))
    return inner.where(F.col("before").isNotNull()).select("range", "before").unionByName(firsts)


def with_next(docs: DataFrame, words: Lexicon) -> DataFrame:
    """``docs`` (doc_id, text) with fingerprint, next_text and next_fingerprint, in descending doc_id; the next of the last is the first.

    Each range of ids is ordered by itself; only its last row looks across, to the first row of the next range that has
    rows. Ties go by text, null ids come last in an order of their own; a single row is its own next.
    """
    inside = Window.partitionBy("range").orderBy(F.col("doc_id").desc_nulls_last(), "text")
    ranged = _ranged(docs).repartition("range")  # the one shuffle of texts, which both readers share: a rank would be limited below it
    ranged = ranged.withColumn("place", F.count(F.lit(1)).over(inside.rowsBetween(Window.unboundedPreceding, Window.currentRow)))
    rows = _printed(ranged, words, "text", "fingerprint").withColumns({"inner_text": F.lead("text").over(inside), "inner_print": F.lead("fingerprint").over(inside)})
    firsts = ranged.where(F.col("place") == 1).select("range", "text")
    links = _following(_ranged(docs.select("doc_id", "text")).select("range").distinct())
    # null-safe: an inferred filter below the shuffle would make it another one
    heads = firsts.join(links, firsts["range"].eqNullSafe(links["range"])).select("before", "text")
    heads = _printed(heads, words, "text", "fingerprint").select("before", F.struct("text", "fingerprint").alias("head"))
    joined = rows.join(heads, (rows["range"] == heads["before"]) & rows["inner_text"].isNull(), "left")
    return joined.select("doc_id", "text", "fingerprint", F.coalesce("inner_text", "head.text").alias("next_text"), F.coalesce("inner_print", "head.fingerprint").alias("next_fingerprint"))


def edited(docs: DataFrame, words: Lexicon) -> DataFrame:
    """Fingerprints of ``docs`` (doc_id, text) and of their edited texts, whose second half is the start of the next document.

    Null texts are empty; rows repeated under one id follow each other by text; an empty table gives an empty result.
    """
    n = F.length("text")
    half = F.floor(n / 2).cast("int")
    new = F.concat(F.substring(F.col("text"), F.lit(1), n - half), F.substring(F.col("next_text"), F.lit(1), half))
    both = with_next(docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")), words).withColumn("edited", new)
    both = _printed(both, words, "edited", "edited_fingerprint")
    return both.select("doc_id", F.length("text").cast("long").alias("n_chars"), F.sha2(F.col("edited").cast("binary"), 256).alias("edited_sha256"), "fingerprint", "edited_fingerprint", likeness(F.col("fingerprint"), F.col("edited_fingerprint")).alias("near_edited"), likeness(F.col("fingerprint"), F.col("next_fingerprint")).alias("near_next"))


def op2_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return edited(docs, lexicon(docs))


QUERIES = {"op2_fingerprints": op2_fingerprints}
ORACLES: dict[str, str] = {}
