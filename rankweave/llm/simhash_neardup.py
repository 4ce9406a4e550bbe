"""Near duplicates by SimHash and anchor-point covering.

The 64 bits are cut into pieces so that two fingerprints within the threshold differ by at most one
bit in some piece (or some pair of pieces). A piece's values are covered by a code: its first 15 bits by the perfect
Hamming code, whose 2,048 words lie within one bit of any value, its other bits by themselves. Every
fingerprint lives at the one anchor that covers it, and is replicated to each anchor within covering
radius plus one that could cover a value one bit away: 8 through the coded bits, one for
each plain bit. Two fingerprints one bit apart in the piece thus meet at the home of either. Pairs are compared per anchor on
all 64 bits, and a pair is reported at the first piece that brings it together, so once.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import FOREST_EDGES, components, dealt, few, once, parallel, release, relieve, settled, slim
from .simhash_fp import ODD, fingerprints, first_shingles, long_fingerprints, several, shingles

#: Most differing bits of linked fingerprints.
THRESHOLD = 4
#: Bits of a piece under the Hamming code, and that code's checks.
CODED, CHECKS = 15, 4


@dataclass(frozen=True)
class AnchorCode:
    """``pieces`` runs of bits, of which every ``taken`` together form one covered value.

    (3, 1) has 2^17 anchors for each of 3 values and suits up to some 10^8 fingerprints; (5, 2) has 2^21 to 2^22 for each of
    10 values, for more copies of each fingerprint but far fewer comparisons. Both find every pair.
    """

    threshold: int = THRESHOLD
    pieces: int = 3
    taken: int = 1

    def __post_init__(self):
        if self.threshold * self.taken // self.pieces > 1:
            raise ValueError("some value has to be within one bit for every linked pair")

    def masks(self) -> list[int]:
        """The bits of each covered value."""
        cuts = [64 * i // self.pieces for i in range(self.pieces + 1)]
        runs = [((1 << b) - 1) ^ ((1 << a) - 1) for a, b in zip(cuts, cuts[1:], strict=False)]
        return [reduce(int.__or__, x) for x in combinations(runs, self.taken)]


def signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def _long(x: int) -> Column:
    return F.lit(signed(x)).cast("long")


def _positions(mask: int) -> list[int]:
    return [i for i in range(64) if mask >> i & 1]


def _syndrome(fp: Column, coded: list[int]) -> Column:
    """The checks of the coded bits that fail, as a number: 0 for a codeword, else 1 + the index of the bit that mends it."""
    checks = [sum(1 << p for i, p in enumerate(coded, 1) if i >> k & 1) for k in range(CHECKS)]
    parity = [F.shiftleft((F.bit_count(fp.bitwiseAND(_long(m))) % 2).cast("int"), k) for k, m in enumerate(checks)]
    return reduce(Column.bitwiseOR, parity)


def _flips(coded: list[int]) -> list[list[int]]:
    """By syndrome: what to flip to reach each codeword that covers the value or a neighbour; the covering one first."""
    bit = [0, *(1 << p for p in coded)]
    return [[bit[s], *(bit[i] | bit[i ^ s] for i in range(1, CODED + 1) if s and i < i ^ s)] for s in range(CODED + 1)]


def _anchors(fp: Column, mask: int) -> tuple[Column, Column]:
    """The anchor where a fingerprint lives, and all to which it goes: bits under the mask, the rest zero."""
    at = _positions(mask)
    coded, plain = at[:CODED], at[CODED:]
    flips = F.element_at(F.array(*(F.array(*map(_long, x)) for x in _flips(coded))), _syndrome(fp, coded) + 1)
    own = fp.bitwiseAND(_long(mask))
    home = own.bitwiseXOR(F.element_at(flips, 1))
    near = F.transform(flips, lambda x: own.bitwiseXOR(x))
    return home, F.concat(near, F.transform(F.array(*(_long(1 << p) for p in plain)), lambda x: home.bitwiseXOR(x)))


def links(prints: DataFrame, code: AnchorCode = AnchorCode()) -> DataFrame:
    """Pairs (a, b) of ids of all fingerprints within the threshold; prints has (id, fp), each fp once. Empty for an empty input."""
    masks = code.masks()
    homes, copies = [], []
    for k, mask in enumerate(masks):
        home, near = _anchors(F.col("fp"), mask)
        homes.append(F.struct(F.lit(k).alias("k"), home.alias("anchor")))
        copies.append(F.arrays_zip(F.array_repeat(F.lit(k), F.size(near)).alias("k"), near.alias("anchor")))
    left = prints.select("id", "fp", F.explode(F.array(*homes)).alias("x")).select("id", "fp", "x.k", "x.anchor")
    right = prints.select(F.col("id").alias("other"), F.col("fp").alias("other_fp"), F.explode(F.concat(*copies)).alias("x")).select("other", "other_fp", F.col("x.k").alias("other_k"), F.col("x.anchor").alias("other_anchor"))
    differ = F.col("fp").bitwiseXOR(F.col("other_fp"))
    within = lambda m: F.bit_count(differ.bitwiseAND(_long(m)))
    # anchors also bring together values up to three bits apart, which the pair's first close piece leaves to itself
    first = reduce(Column.__and__, [F.when(F.col("k") == k, within(m) <= 1).otherwise((F.col("k") < k) | (within(m) > 1)) for k, m in enumerate(masks)])
    met = (F.col("k") == F.col("other_k")) & (F.col("anchor") == F.col("other_anchor"))
    # the planner's guess at the size of exploded rows is far too low, and it would broadcast them
    return left.join(right.hint("merge"), met & (F.col("fp") < F.col("other_fp")) & (F.bit_count(differ) <= code.threshold) & first).select(F.col("id").alias("a"), F.col("other").alias("b"))


def near_duplicates(documents: DataFrame, code: AnchorCode = AnchorCode()) -> DataFrame:
    """(doc_id, fp, component_id) for every row of (doc_id, text).

    component_id is the smallest doc_id that links reach; a row without doc_id links nothing, and has the component of its fingerprint, null if no other row has
    that. Null and word-free texts have fingerprint
    zero and link like any other; rows that repeat a doc_id each come back; other columns are ignored. Equal fingerprints become one
    before anything is compared, so thousands of copies cost one row.
    """
    prints = settled(documents.select("doc_id", "text").mapInArrow(fingerprints, "doc_id long, fp long"))
    alike = settled(prints.where("doc_id IS NOT NULL").groupBy("fp").agg(F.min("doc_id").alias("id")))
    reached = components(links(dealt(alike), code))
    classes = settled(alike.join(reached, alike["id"] == reached["node"], "left").select("fp", F.coalesce("component", "id").alias("component_id")))
    return prints.join(classes, "fp", "left").select("doc_id", "fp", "component_id")


def keep_one(documents: DataFrame, code: AnchorCode = AnchorCode()) -> DataFrame:
    """The rows whose doc_id is the smallest of their component, each (doc_id, text) once, and rows without doc_id; all their columns. Texts aren't shuffled for it unless very many rows go."""
    found = near_duplicates(documents, code).where("doc_id IS NOT NULL")
    gone = settled(found.groupBy("doc_id").agg(F.min("component_id").alias("c")).where("doc_id <> c").select("doc_id"))
    return once(documents.join(few(gone, gone.count()), "doc_id", "left_anti"))


# Near copies by shingle similarity: bands of long fingerprints bring candidates together, shared first shingles those that no band does, the texts themselves decide.

#: Words of a shingle, and the least Jaccard similarity as a fraction so that no rounding decides.
WIDTH, OVER, UNDER = 5, 4, 5
#: Lanes of 64 bits in a long fingerprint.
LANES = 8
#: Bits of a band, taken four at a time. Sets alike to 0.8 differ in 15 % of the bits, so that a band is equal with a chance of 0.07, and one of 80 with 0.99 (0.999 at 0.85).
#: At that distance anchors find fewer for a row each: they are made for pairs that differ in few bits.
BAND_BITS, NIBBLE = 16, 4
#: Bits of a lane, and share of all bits, in which candidates of bands may differ: some three deviations more than the mean at similarity 0.8. Pairs beyond are left to the first shingles.
LANE_BITS, BIT_SHARE = 18, 0.23
#: Rounds against the heads of groups, bands in each, and bits of the next lane but one that a group also shares, others in every round, so that chance neighbours hardly get in between copies. They decide the cost, not what is found.
ROUNDS, HEADED, ASIDE = 4, 16, 8
#: Bands whose rows are on disk at a time: their pairs are settled, and their shuffle files can go, before those of the next ones are written. The components are the same for any number.
BANDS_AT_ONCE = 40
#: Shingles that come last in the order by which sets have first ones: of those that several have, the most frequent. They decide the cost, not what is found.
LATE = 1 << 18
#: Bytes of shingle sets that a worker remembers.
KNOWN_BYTES = 32 << 20


@dataclass(frozen=True)
class Band:
    """Nibbles (lane, first bit) side by side, and a lane of which they tell nothing."""

    nibbles: tuple[tuple[int, int], ...]
    beside: int

    def value(self) -> Column:
        return reduce(Column.bitwiseOR, [F.shiftleft(F.shiftrightunsigned(F.col("fps")[lane], at).bitwiseAND(_long((1 << NIBBLE) - 1)), NIBBLE * i) for i, (lane, at) in enumerate(self.nibbles)])


def bands() -> list[Band]:
    """Each bit in one band of its own lane and one across four lanes; half of them in another across every second lane. Two bands share a nibble at most."""
    own = [Band(tuple((lane, at + NIBBLE * i) for i in range(4)), (lane + 1) % LANES) for at in range(0, 64, BAND_BITS) for lane in range(LANES)]
    across = [Band(tuple((group + i, at) for i in range(4)), (group + 4) % LANES) for at in range(0, 64, NIBBLE) for group in range(0, LANES, 4)]
    slanted = [Band(tuple((2 * i, (at + 7 * NIBBLE * i) % 64) for i in range(4)), 2 * (at // NIBBLE % 4) + 1) for at in range(0, 64, NIBBLE)]
    return own + across + slanted


def _distance(a: str, b: str, lanes: int) -> Column:
    return reduce(Column.__add__, [F.bit_count(F.col(a)[i].bitwiseXOR(F.col(b)[i])) for i in range(lanes)])


def _could(n: str, m: str) -> Column:
    """Whether sets of these sizes can be similar enough."""
    return UNDER * F.least(n, m) >= OVER * F.greatest(n, m)


def _may(n: str, m: str, bits: Column) -> Column:
    """Whether sets of these sizes whose parities differ in so many bits can be similar enough: they differ in at least as many members. Leaves out no pair that is."""
    return (OVER + UNDER) * bits <= (UNDER - OVER) * (F.col(n) + F.col(m))


def _verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """For mapInArrow over (a, b, text_a, text_b): the pairs whose sets are similar enough."""
    for batch in batches:
        known: dict[tuple, np.ndarray] = {}
        keep, held = [], 0
        for row in zip(*(batch.column(i) for i in range(4)), strict=True):
            a, b = row[0].as_py(), row[1].as_py()
            sets = []
            for key, text in ((a, row[2]), (b, row[3])):
                raw = text.as_py().encode()
                at = (key, len(raw), hash(raw))
                if at not in known:
                    if held > KNOWN_BYTES:
                        known, held = {}, 0
                    known[at] = shingles(raw, WIDTH)
                    held += known[at].nbytes + 200
                sets.append(known[at])
            both = len(np.intersect1d(*sets, assume_unique=True))
            keep.append((OVER + UNDER) * both >= OVER * (len(sets[0]) + len(sets[1])))
        yield batch.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))
    relieve()


def _alike(documents: DataFrame, pairs: DataFrame, rows: int) -> DataFrame:
    """The pairs (a, b) of doc_ids whose texts' whole sets are similar enough; pairs are settled, and so many. Texts that are in no pair aren't shuffled."""
    ids = pairs.select(F.explode(F.array("a", "b")).alias("doc_id")).distinct()
    texts = documents.select("doc_id", "text").where("text IS NOT NULL").join(few(ids, 2 * rows), "doc_id", "left_semi")
    both = pairs.join(texts.toDF("a", "text_a"), "a").join(texts.toDF("b", "text_b"), "b").select("a", "b", "text_a", "text_b")
    return settled(dealt(both).mapInArrow(_verify, "a long, b long"))


def near_copies(documents: DataFrame) -> DataFrame:
    """(doc_id, component_id) for every doc_id that isn't the smallest one reached by links; documents link if their five-word shingles are alike to 0.8 or more.

    Equal sets are one from the start. A few rounds compare every set with the smallest doc_id of its groups, which
    joins dense groups at a cost in proportion to their size. Then sets meet in all bands, a few at a time, and every pair that
    isn't joined yet is compared: within a component there is nothing to find, so only pairs across components come out of the join, and what a pass joins the next one leaves out. Parities of the sets leave out pairs
    that differ in too many members to be alike. Bands and their filters miss some links, most among sets of few members; so at last sets meet in
    their first shingles, of which every two that are alike share one, and no link is lost.
    Null and word-free texts are alike among themselves. Rows without doc_id link nothing.
    """
    every = documents.select("doc_id", "text").where("doc_id IS NOT NULL")
    prints = settled(every.mapInArrow(long_fingerprints(WIDTH, LANES), "doc_id long, h1 long, h2 long, n int, fps array<long>, odd array<long>"))
    classes = settled(prints.groupBy("h1", "h2").agg(F.min(F.struct("doc_id", "n", "fps", "odd")).alias("s")).select("h1", "h2", F.col("s.doc_id").alias("id"), "s.n", "s.fps", "s.odd"))
    same = prints.select("doc_id", "h1", "h2").join(classes.select("h1", "h2", "id"), ["h1", "h2"]).where("doc_id <> id").select(F.col("id").alias("a"), F.col("doc_id").alias("b"))
    places, most = list(enumerate(bands())), int(BIT_SHARE * 64 * LANES)

    def placed(df: DataFrame, some: list[tuple[int, Band]], *keep: str, turn: int | None = None) -> DataFrame:
        """A row for each set and band: the band's number and bits as one key, the lane beside it, and in a round bits of yet another lane."""
        aside = lambda band: F.shiftrightunsigned(F.col("fps")[(band.beside + 1) % LANES], 64 - ASIDE * (turn + 1)).bitwiseAND(_long((1 << ASIDE) - 1))
        key = lambda k, band: F.lit(k << BAND_BITS).bitwiseOR(band.value().cast("int"))
        at = [F.struct((key(k, band) if turn is None else F.shiftleft(key(k, band).cast("long"), ASIDE).bitwiseOR(aside(band))).alias("key"), F.col("fps")[band.beside].alias("tag")) for k, band in some]
        return df.select(*keep, F.explode(F.array(*at)).alias("at")).select(*keep, "at.key", "at.tag")

    close = (F.bit_count(F.col("tag").bitwiseXOR(F.col("tag2"))) <= LANE_BITS) & _could("n", "n2")
    folded = [reduce(Column.bitwiseXOR, [F.col("odd")[i] for i in range(k, ODD, 2)]).alias(f"odd{k}") for k in (0, 1)]  # parities of coarser residues
    sets = classes.where("n > 0").select("id", "n", "fps", *folded)
    found, tested = [], []

    def together(tables: list[DataFrame]) -> DataFrame:
        return reduce(DataFrame.unionByName, tables).coalesce(parallel(documents.sparkSession))

    def joined(rows: DataFrame) -> DataFrame:
        """The rows, each of a set, with its component c so far. Links become a forest of theirs."""
        if not found:
            return rows.withColumn("c", F.col("id"))
        known = components(together(found), FOREST_EDGES)
        found[:] = [known.select(F.col("component").alias("a"), F.col("node").alias("b"))]
        return settled(rows.join(known, F.col("id") == F.col("node"), "left").select(*rows.columns, F.coalesce("component", "id").alias("c")))

    def compared(pairs: DataFrame) -> bool:
        """Let the texts decide on pairs; whether any are alike. No pair is compared twice."""
        pairs = settled(pairs)
        rows = pairs.count()
        if not rows:
            return False
        tested.append(pairs)
        more = _alike(documents, pairs, rows)
        if more.isEmpty():
            return False
        found.append(more)
        return True

    def fresh(pairs: DataFrame) -> DataFrame:
        return pairs.join(together(tested), ["a", "b"], "left_anti") if tested else pairs

    grouped = dealt(joined(sets))
    for turn in range(ROUNDS):
        some = [places[(turn * HEADED + i) % (64 // BAND_BITS * LANES)] for i in range(HEADED)]
        grouped_at = placed(grouped, some, "id", "c", "n", turn=turn)
        heads = grouped_at.groupBy("key").agg(F.min(F.struct("id", "c", "n", "tag")).alias("h"), F.count("*").alias("m")).where("m > 1")
        met = grouped_at.join(heads.select("key", F.col("h.id").alias("a"), *(F.col(f"h.{x}").alias(f"{x}2") for x in ("c", "n", "tag"))).hint("merge"), "key")
        met = fresh(met.where((F.col("a") < F.col("id")) & (F.col("c") != F.col("c2")) & close).select("a", F.col("id").alias("b"), F.bit_count(F.col("tag").bitwiseXOR(F.col("tag2"))).alias("far")))
        more = compared(met.groupBy("b").agg(F.min(F.struct("far", "a")).alias("x")).select("x.a", "b"))
        if more:
            grouped = dealt(joined(sets))
        release(documents.sparkSession)
        if not more:
            break
    slim(documents.sparkSession)
    fine = parallel(documents.sparkSession)
    prints_of = lambda a, f, n, o: classes.select(F.col("id").alias(a), F.col("fps").alias(f), F.col("n").alias(n), F.col("odd").alias(o))
    shown = ["id", "c", "n", "odd0", "odd1"]

    def met_in(rows: DataFrame, met: Column) -> DataFrame:
        """Pairs (a, b) of ids with a row of the same key each for which a condition holds, those of one component left out."""
        rows = rows.repartition(fine, "key")
        # where all are of one component no row is left: one pass over a key's rows tells, without a row for each that stays
        at = Window.partitionBy("key")
        both = rows.withColumns({"high": F.max("c").over(at), "low": F.min("c").over(at)})
        upper = both.where(F.col("c") > F.col("low")).select(*rows.columns)
        lower = both.where(F.col("c") < F.col("high")).select(*(F.col(x).alias(f"{x}2") for x in rows.columns))
        return upper.join(lower.hint("merge"), (F.col("key") == F.col("key2")) & (F.col("c2") < F.col("c")) & met).select(F.least("id", "id2").alias("a"), F.greatest("id", "id2").alias("b")).distinct()

    def looked(pairs: DataFrame) -> DataFrame:
        """Pairs that aren't compared yet, with fingerprints f, g, sizes n, n2 and parities o, p."""
        return fresh(pairs).join(prints_of("a", "f", "n", "o"), "a").join(prints_of("b", "g", "n2", "p"), "b").where(_may("n", "n2", _distance("o", "p", ODD)))

    apart = reduce(Column.__add__, [F.bit_count(F.col(x).bitwiseXOR(F.col(f"{x}2"))) for x in ("odd0", "odd1")])
    for first in range(0, len(places), BANDS_AT_ONCE):
        rows = placed(grouped, places[first : first + BANDS_AT_ONCE], *shown)  # no more columns than that, as these rows are most of what is shuffled
        if compared(looked(met_in(rows, close & _may("n", "n2", apart))).where(_distance("f", "g", LANES) <= most).select("a", "b")) and first + BANDS_AT_ONCE < len(places):
            grouped = dealt(joined(sets))
        release(documents.sparkSession)
        slim(documents.sparkSession)

    # no band has brought some links together: sets that share so much share one of their first shingles, and in the first that they share
    # neither has fewer left, that one included, than both have in common
    late = every.select("text").mapInArrow(several(WIDTH), "shingle long, times long").groupBy("shingle").agg(F.sum("times").alias("times")).orderBy(F.desc("times"), "shingle").limit(LATE).toArrow().sort_by("shingle")
    firsts = every.mapInArrow(first_shingles(WIDTH, OVER, UNDER, *(late[x].to_numpy() for x in ("shingle", "times"))), "doc_id long, h1 long, h2 long, n int, firsts array<long>")
    firsts = firsts.where("n > 0").groupBy("h1", "h2").agg(F.min(F.struct("doc_id", "n", "firsts")).alias("s")).select(F.col("s.doc_id").alias("id"), "s.n", "s.firsts")
    rows = dealt(joined(firsts)).select("id", "c", "n", F.posexplode("firsts").alias("at", "key"))
    shared = (OVER + UNDER) * F.least(F.col("n") - F.col("at"), F.col("n2") - F.col("at2")) >= OVER * (F.col("n") + F.col("n2"))
    compared(looked(met_in(rows, _could("n", "n2") & shared)).select("a", "b"))
    release(documents.sparkSession)
    slim(documents.sparkSession)
    return components(together([*found, same]), FOREST_EDGES).select(F.col("node").alias("doc_id"), F.col("component").alias("component_id"))


def keep_one_of_copies(documents: DataFrame) -> DataFrame:
    """The rows whose doc_id is the smallest of its near copies, each (doc_id, text) once, and rows without doc_id; all their columns.

    Ids that go are sent to every task if few enough, so that texts aren't shuffled; else by a join.
    """
    gone = settled(near_copies(documents).select("doc_id"))
    return once(documents.join(few(gone, gone.count()), "doc_id", "left_anti"))
