"""SpotSigs fingerprints; DataFrame functions only.

A text is cut in words (runs of letters and digits, lower-cased). Each common
word is an anchor: with the first ``chain`` content words among the ``reach``
words after it, it makes a signature. The distinct signatures, as 32-bit
hashes in order, written in hexadecimal, are the fingerprint; likeness is the
Jaccard coefficient of two fingerprints. A text without a signature gets one for
each of its words; without words, one for the whole text; the empty text has the
empty fingerprint, which is like itself only (1, else 0).

Classes join all texts, wherever they stand, whose fingerprints are linked by
``100 * |A & B| >= percent * |A | B|``, in integers. Equal fingerprints are
collapsed. The others are searched in partitions of lengths: two linked sets of
n signatures share one of their first ``n - ceil(t * n) + 1`` in any global
order (rarest first, by a sketch of fixed size), and their lengths differ by the
factor 1 / t at most, so a text meets its own partition and, only if its partners
can be that short, the one below. Pairs are pruned by lengths and by what the
shared places leave possible, and then counted exactly; pairs that earlier links
already join are not looked at, as they change no class. A class is named by its
smallest id; rows without an id link with nothing.

Null texts count as empty. Rows with equal ids are neighbours in an order that
the text decides. A row without an id is its own next document, and no other's. An empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.rng import bisected
from .exchange import components, input_partitions, saved, small

#: Common words that anchor signatures, by language.
ANCHORS = tuple(
    (
        "a an and are as at be by for from had has have he in is it not of on or that the they this to was were which will with you "
        "au aux ce dans de des du elle en est et il la le les mais ne ou par pas pour qui que se sur un une "
        "aber als auf das dem den der die ein eine er es für ich im ist mit nicht sich sie und von war zu "
        "al como con del el entre esta este hay las los lo más no para pero por si sin su sus una uno y"
    ).split()
)

#: Counters of the signatures' sketch: its size does not depend on the corpus.
SKETCH = 1 << 17
#: Turns in which each set meets one other, before what is left is met pair by pair.
STARS = 3


def hashed(column: Column) -> Column:
    return F.xxhash64(column).bitwiseAND(F.lit(0xFFFFFFFF))


class SpotSigs:
    def __init__(self, chain: int = 2, reach: int = 8, percent: int = 80):
        if not 1 <= percent <= 100:
            raise ValueError("percent is from 1 to 100")
        self.chain, self.reach, self.percent = chain, reach, percent

    def with_signatures(self, rows: DataFrame, text: str, out: str) -> DataFrame:
        """Adds ``out``: the sorted distinct hashes. Words are an own column first, so they are cut once."""
        words = F.filter(F.split(F.lower(F.col(text)), r"[^\p{L}\p{N}]+"), lambda w: w != "")
        chain, reach = self.chain, self.reach
        rows = rows.withColumn("__words", words)
        spots = F.transform(
            "__words",
            lambda w, i: F.when(w.isin(*ANCHORS), F.concat_ws(" ", w, F.slice(F.filter(F.slice(F.col("__words"), i + 2, reach), lambda x: ~x.isin(*ANCHORS)), 1, chain))),
        )
        # an anchor without a content word after it is no signature
        rows = rows.withColumn("__spots", F.filter(spots, lambda s: s.contains(" ")))
        source = F.when(F.size("__spots") > 0, F.col("__spots")).when(F.size("__words") > 0, F.col("__words")).when(F.col(text) != "", F.array(text)).otherwise(F.array().cast("array<string>"))
        return rows.withColumn(out, F.array_sort(F.array_distinct(F.transform(source, hashed)))).drop("__words", "__spots")

    @staticmethod
    def fingerprint(column: str) -> Column:
        return F.array_join(F.transform(column, lambda h: F.lpad(F.lower(F.hex(h)), 8, "0")), "")

    @staticmethod
    def likeness(a: str, b: str) -> Column:
        common = F.size(F.array_intersect(a, b))
        either = F.size(a) + F.size(b) - common
        return F.when(either == 0, F.lit(1.0)).otherwise(common / F.greatest(either, F.lit(1))).cast("double")

    def fingerprints(self, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
        """(id, fingerprint, n_signatures) for each row."""
        rows = docs.select(F.col(id_col), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("__text"))
        rows = self.with_signatures(rows, "__text", "__sigs")
        return rows.select(id_col, self.fingerprint("__sigs").alias("fingerprint"), F.size("__sigs").alias("n_signatures"))

    # -- likeness to an edited text and to the next document -------------
    def neighbours(self, docs: DataFrame, id_col: str, text_col: str, work) -> DataFrame:
        """``work(rows, window)`` on rows (id, text, ghost) cut in ranges of ids; each range ends with a copy of the next one's first row."""
        base = docs.select(F.col(id_col).cast("long").alias("id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))
        parts = min(4096, 4 * input_partitions(docs))
        shares = F.array(*[F.lit(i / parts) for i in range(1, parts)])
        cuts = sorted(set(base.agg(F.percentile_approx("id", shares, F.lit(max(10_000, 20 * parts))).alias("q")).first()["q"] or []))
        # rows without an id have no place in the ring: they are dealt by their texts
        apart = -1 - F.pmod(F.xxhash64("text"), F.lit(parts))
        base = bisected(base, "__at", cuts, "id").withColumn("part", F.when(F.col("id").isNull(), apart).otherwise(F.col("__at")).cast("long")).drop("__at")
        firsts = base.where("id is not null").groupBy("part").agg(F.min("id").alias("first"))
        # at most 4096 rows
        order = Window.orderBy("part")
        last = F.max("part").over(Window.partitionBy())
        firsts = saved(firsts.select(F.col("first").alias("id"), F.col("part").alias("own"), F.coalesce(F.lag("part").over(order), last).alias("into"), F.lag("part").over(order).isNull().alias("wraps")), 1)
        ghosts = base.join(F.broadcast(firsts), "id")
        # of equal ids, the first in the order of rows is the neighbour
        ghosts = ghosts.groupBy("id", "into", "wraps").agg(F.min_by("text", F.sha2("text", 256)).alias("text"))
        rows = base.select("part", "id", "text", F.lit(0).alias("ghost")).unionByName(ghosts.select(F.col("into").alias("part"), "id", "text", F.when(F.col("wraps"), 2).otherwise(1).alias("ghost")))
        return work(rows, Window.partitionBy("part").orderBy("ghost", "id", F.sha2("text", 256)))

    def compare(self, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
        """Per row: id, n_chars, edited_sha256, both fingerprints, near_edited, near_next."""

        def work(rows: DataFrame, order: Window) -> DataFrame:
            rows = self.with_signatures(rows, "text", "sigs")
            n = F.length("text")
            swap = F.floor(n / 4).cast("int")
            after = lambda c: F.when(F.col("id").isNull(), F.col(c)).otherwise(F.coalesce(F.lead(c).over(order), F.col(c)))
            rows = rows.withColumn("next_text", after("text")).withColumn("next_sigs", after("sigs"))
            rows = rows.where("ghost = 0").withColumn("edited", F.concat(F.substring("text", F.lit(1), n - swap), F.substring("next_text", F.lit(1), swap)))
            rows = rows.withColumn("n_chars", n.cast("long")).drop("text", "next_text")
            rows = self.with_signatures(rows, "edited", "edited_sigs")
            return rows.select(
                F.col("id").alias(id_col), "n_chars", F.sha2("edited", 256).alias("edited_sha256"),
                self.fingerprint("sigs").alias("fingerprint"), self.fingerprint("edited_sigs").alias("edited_fingerprint"),
                self.likeness("sigs", "edited_sigs").alias("near_edited"), self.likeness("sigs", "next_sigs").alias("near_next"),
            )

        return self.neighbours(docs, id_col, text_col, work)

    # -- classes of near copies ------------------------------------------
    def lengths(self, longest: int) -> list[int]:
        """First lengths of the partitions; each spans more than the factor 1 / t, so partners lie in one or in neighbours."""
        cuts = [1]
        while cuts[-1] <= longest:
            n = cuts[-1]
            for _ in range(4):
                n = n * 100 // self.percent + 1
            cuts.append(n)
        return cuts

    def postings(self, sets: DataFrame) -> tuple[DataFrame, DataFrame]:
        """(key, s, at) of ``sets`` (s, sigs): a prefix signature in a partition of lengths, and length and place as one number; and (s, prefix).

        ``sigs`` are distinct and not empty. Keys of one set only are left out.
        """
        t = self.percent
        seen = sets.select(F.explode("sigs").alias("v")).groupBy(F.col("v").bitwiseAND(F.lit(SKETCH - 1)).alias("at")).count().collect()
        counts = [0] * SKETCH
        for r in seen:
            counts[r["at"]] = r["count"]
        longest = sets.agg(F.max(F.size("sigs"))).first()[0] or 0
        # one constant, folded once
        sketch = F.split(F.lit(",".join(map(str, counts))), ",").cast("array<bigint>")
        cuts = F.split(F.lit(",".join(map(str, self.lengths(longest)))), ",").cast("array<bigint>")
        n = F.size("sigs")
        least = lambda size: F.floor((size * t + 99) / 100).cast("int")
        ranked = F.array_sort(F.transform("sigs", lambda v: F.element_at(sketch, (v.bitwiseAND(F.lit(SKETCH - 1)) + 1).cast("int")) * F.lit(1 << 32) + v + F.lit(1 << 31)))
        part = F.size(F.filter(cuts, lambda c: c <= n))
        rows = sets.select("s", n.alias("n"), part.alias("part"), F.element_at(cuts, part).alias("low"), F.transform(F.slice(ranked, F.lit(1), n - least(n) + 1), lambda v: (v % F.lit(1 << 32) - F.lit(1 << 31)).cast("int")).alias("prefix"))
        rows = saved(rows)
        prefixes = rows.select("s", "prefix")
        # partners in the partition below are shorter than this one's first length
        parts = F.when(least(F.col("n")) < F.col("low"), F.array(F.col("part"), F.col("part") - 1)).otherwise(F.array("part"))
        rows = rows.select("s", "n", F.explode(parts).alias("part"), "prefix").select("s", "n", "part", F.posexplode("prefix").alias("pos", "v"))
        rows = rows.select(((F.col("v") + F.lit(1 << 31)) * F.lit(1 << 16) + F.col("part")).alias("key"), "s", (F.col("n").cast("long") * F.lit(1 << 32) + F.col("pos")).alias("at"))
        # of a linked pair, the shorter shares its first place within n - ceil(2t / (1 + t) * n) + 1: a key without such a set is of no use
        n, place, every = F.shiftright("at", 32), F.col("at").bitwiseAND(F.lit(0xFFFFFFFF)), Window.partitionBy("key")
        early = place <= n - F.floor((n * 2 * t + 99 + t) / (100 + t))
        rows = rows.withColumn("m", F.count(F.lit(1)).over(every)).withColumn("early", F.max(early).over(every))
        return rows.where("m > 1 and early").drop("m", "early"), prefixes

    def fits(self, a: str, b: str) -> Column:
        """Whether the lengths of two places can belong to a link."""
        x, y = (F.shiftright(c, 32) for c in (a, b))
        return F.least(x, y) * 100 >= F.greatest(x, y) * self.percent

    def verified(self, pairs: DataFrame, sets: DataFrame) -> DataFrame:
        """(a, b, id_a, id_b) of the ``pairs`` (a, b) that are linked."""
        pairs = saved(pairs)
        one = sets.select(F.col("s").alias("a"), F.col("id").alias("id_a"), F.col("sigs").alias("sigs_a"))
        other = sets.select(F.col("s").alias("b"), F.col("id").alias("id_b"), F.col("sigs").alias("sigs_b")).join(small(pairs.select("b").distinct()), "b", "left_semi")
        both = one.join(small(pairs), "a").join(other, "b").withColumn("common", F.size(F.array_intersect("sigs_a", "sigs_b")))
        return saved(both.where(F.col("common") * 100 >= (F.size("sigs_a") + F.size("sigs_b") - F.col("common")) * self.percent).select("a", "b", "id_a", "id_b"))

    def linked(self, sets: DataFrame) -> DataFrame:
        """Links (a, b, id_a, id_b) that join whatever all links of ``sets`` join.

        Some times, each set meets one of those that stand for its keys; what that joins is one component.
        Then every pair that shares a key and is not yet in one component is
        looked at, so a large group of near copies costs as many pairs as it
        has sets, and nothing is left out.
        """
        held, prefixes = self.postings(sets)
        held, every = saved(held), Window.partitionBy("key")
        links = None
        for turn in range(STARS + 1):
            if links is None:
                rows = held.withColumn("c", F.col("s"))
            else:
                roots = components(links.select("a", "b")).select(F.col("id").alias("s"), "root")
                rows = held.join(small(roots), "s", "left").select("key", "s", "at", F.coalesce("root", "s").alias("c"))
            if turn < STARS:
                head = F.min(F.struct(F.xxhash64("s", F.lit(turn)), F.col("s"), F.col("at"), F.col("c"))).over(every)
                rows = rows.withColumn("head", head).where("head.c <> c").withColumn("at_a", F.col("head.at"))
                # each set with the one that it meets most often
                met = rows.where(self.fits("at_a", "at")).groupBy("s", F.col("head.s").alias("h")).agg(F.count(F.lit(1)).alias("m"))
                # what shares one signature only is left to the last turn, which looks at all that is not joined by then
                met = met.where("m > 1").groupBy("s").agg(F.max_by("h", F.struct("m", F.xxhash64("h", F.lit(turn)))).alias("h"))
                pairs = met.select(F.least("s", "h").alias("a"), F.greatest("s", "h").alias("b")).distinct()
            else:
                # of two sets in different components, one is not in the key's commonest; keys of one component are done
                rows = rows.withColumn("minor", F.col("c") != F.mode("c").over(every)).withColumn("any", F.max("minor").over(every)).where("any").drop("any")
                rows = saved(rows)
                rows = rows.join(prefixes.join(small(rows.select("s").distinct()), "s", "left_semi"), "s")
                x, y = (rows.select("key", *[F.col(c).alias(f"{c}_{k}") for c in ("s", "at", "c", "minor", "prefix")]) for k in "ab")
                size, place = (lambda c: F.shiftright(c, 32)), (lambda c: F.col(c).bitwiseAND(F.lit(0xFFFFFFFF)).cast("int"))
                # a pair is met at the first place that it shares: behind it no more can be shared than the shorter rest
                before = lambda k: F.slice(f"prefix_{k}", F.lit(1), place(f"at_{k}"))
                most = 1 + F.least(size("at_a") - place("at_a") - 1, size("at_b") - place("at_b") - 1)
                enough = most * (100 + self.percent) >= (size("at_a") + size("at_b")) * self.percent
                # nor can what both prefixes share and the longer rest
                rest = F.greatest(size("at_a") - F.size("prefix_a"), size("at_b") - F.size("prefix_b"))
                enough &= (F.size(F.array_intersect("prefix_a", "prefix_b")) + rest) * (100 + self.percent) >= (size("at_a") + size("at_b")) * self.percent
                new = (F.col("c_a") != F.col("c_b")) & (~F.col("minor_b") | (F.col("s_a") < F.col("s_b")))
                met = x.where("minor_a").join(y, (x["key"] == y["key"]) & new & self.fits("at_a", "at_b") & enough & ~F.arrays_overlap(before("a"), before("b")))
                pairs = met.select(F.least("s_a", "s_b").alias("a"), F.greatest("s_a", "s_b").alias("b")).distinct()
            found = self.verified(pairs, sets)
            links = found if links is None else links.unionByName(found)
        return links

    def classes(self, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
        """(id, class_id) of the ids whose class has a smaller id than their own."""
        rows = docs.where(F.col(id_col).isNotNull()).select(F.col(id_col).cast("long").alias("id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))
        rows = self.with_signatures(rows, "text", "__sigs")
        sigs = F.transform("__sigs", lambda h: (h - F.lit(1 << 31)).cast("int"))
        # numbered and written once: a row's number names its set
        sets = saved(rows.select(F.monotonically_increasing_id().alias("s"), "id", sigs.alias("sigs")))
        keyed = sets.select("s", "id", F.sha2(F.array_join("sigs", ","), 256).alias("key"))
        firsts = keyed.groupBy("key").agg(F.min(F.struct("s", "id")).alias("f"), F.count(F.lit(1)).alias("m")).where("m > 1").select("key", "f")
        copies = saved(keyed.join(small(firsts), "key").where("s <> f.s").select("s", "id", F.col("f.id").alias("other")))
        distinct = sets.where(F.size("sigs") > 0).join(small(copies.select("s")), "s", "left_anti")
        links = self.linked(distinct).select(F.col("id_a").alias("a"), F.col("id_b").alias("b"))
        edges = links.unionByName(copies.select(F.col("id").alias("a"), F.col("other").alias("b")))
        return components(edges).select(F.col("id").alias(id_col), F.col("root").alias("class_id"))

    def apply(self, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
        """``compare`` and each row's class of near copies, searched over all fingerprints."""
        moved = self.classes(docs, id_col, text_col)
        return self.compare(docs, id_col, text_col).join(small(moved), id_col, "left").withColumn("class_id", F.coalesce("class_id", id_col))
