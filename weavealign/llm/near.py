"""Jaccard join of word-shingle sets by adaptive multi-match prefixes.

Shingles have a global order: a bounded sketch of hashed counters gives each shingle a level (how far its counter
stands out), rarer levels first, hash order within a level. Two sets of Jaccard t or more share at least l shingles
of their l-prefixes (size - ceil(t * size) + l first shingles). Each document picks its own l: a longer prefix
costs rows, but a pair then needs min(l, l') common prefix shingles before it is verified, which shuts out
documents that merely share a passage. Verification counts the whole sets. The sketch has a fixed size: at a load of L shingles a counter, a shingle stands out
from about 4 * sqrt(L) documents on, so the longest list of a shingle taken for rare grows with the root of the input.

Equal sets are one class from the start. Then each prefix shingle's documents form a star round the one with the
smallest part of rare shingles (of many edited copies, that is the text they come from); the stars' well-supported pairs are verified and joined to components. Only pairs of different components are
counted, one side always outside the shingle's first component, so that thousands of near copies of one text
cost a star and no square. No pair that could be a link between components is left out, so components are exact.

Defined cases: null, empty or blank text: no shingles, linked with nothing; fewer words than the shingle: the whole
sequence is one shingle; null doc_id: n_shingles with a null component_id, linked with nothing; repeated
rows of one doc_id: one row out for each row in; where their texts differ, a link of either is a link of the id.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from weavealign.llm.common import Workspace, components, lean, ship, table
from weavealign.llm.idfilter import filter_of, may_hold
from weavealign.llm.words import U, Words, iter_words, lists, mix, signed, text_buffers, window_hashes

SHINGLE, PERCENT = 5, 75
#: Counters of the sketch (its memory on each worker is four bytes each, whatever the input) and their blocks.
COUNTERS, BLOCK = 1 << 20, 1 << 10
#: Cost model: how many other documents a shingle of no standing is expected in.
BASE_RATE = 0.005
#: Size, required matches, part of rare shingles and place share one number beside each prefix shingle. The place is kept as
#: a part of the size, rounded down; it reads back exactly up to 2^PLACE_BITS shingles, and beyond that never too high.
MATCH_BITS, RARE_BITS, PLACE_BITS = 14, 8, 12
#: Parity bits of a set, in numbers of 64. Sets of more than twice as many shingles as bits have none, for all their pairs would pass.
BITS = 1024
QUADS = [f"q{k}" for k in range(BITS // 64)]
#: The end of level 0 in the global order.
FAR = (1 << 60) - 1


def _shingles(w: Words, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all shingles in row order (with repeats), and row offsets; short rows give one."""
    n = np.diff(w.doff)
    k = np.where(n >= width, n - width + 1, (n > 0).astype(n.dtype))
    off = np.concatenate([[0], np.cumsum(k)])
    out = np.empty(off[-1], U)
    full = np.flatnonzero(n >= width)
    h = window_hashes(w.h, width)
    if len(full):
        ok = w.inside(width)
        long_rows = np.repeat(n >= width, k)
        out[long_rows] = h[ok]
    for i in np.flatnonzero((n > 0) & (n < width)):
        x = w.h[w.doff[i] : w.doff[i + 1]]
        out[off[i]] = mix(window_hashes(x, len(x), 3))[0]
    return out, off


def _count(width: int):
    """Rows (text) -> the counters of the task, in blocks."""

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(COUNTERS, np.int64)
        shift = U(64 - COUNTERS.bit_length() + 1)
        held: list[np.ndarray] = []
        for b in batches:
            for w in iter_words(*text_buffers(b.column(0)), fold=True):
                held.append((_shingles(w, width)[0] >> shift).astype(np.int32))
                if sum(map(len, held)) > COUNTERS:
                    total += np.bincount(np.concatenate(held), minlength=COUNTERS)
                    held.clear()
        if held:
            total += np.bincount(np.concatenate(held), minlength=COUNTERS)
        used = [k for k in range(COUNTERS // BLOCK) if total[k * BLOCK : (k + 1) * BLOCK].any()]
        if used:
            yield pa.RecordBatch.from_arrays([pa.array(used, pa.int32()), pa.array([total[k * BLOCK : (k + 1) * BLOCK].astype("<u4").tobytes() for k in used])], ["block", "counts"])

    return run


@lean
def _add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    sums: dict[int, np.ndarray] = {}
    for b in batches:
        for k, c in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
            sums[k] = sums.get(k, 0) + np.frombuffer(c, "<u4").astype(np.int64)
    if sums:
        yield pa.RecordBatch.from_arrays([pa.array(list(sums), pa.int32()), pa.array([v.astype("<i8").tobytes() for v in sums.values()])], ["block", "counts"])


def sketch(texts: DataFrame, width: int) -> np.ndarray:
    """Hashed counters over the shingles of all texts: COUNTERS of them at any size of the input."""
    parts = texts.mapInArrow(_count(width), "block int, counts binary")
    parts = parts.repartition(16, "block").mapInArrow(_add, "block int, counts binary")
    out = np.zeros(COUNTERS, np.int64)
    for r in parts.collect():  # at most COUNTERS / BLOCK blocks and as many counters
        out[r["block"] * BLOCK : (r["block"] + 1) * BLOCK] += np.frombuffer(r["counts"], "<i8")
    return out


def levels(counters: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each counter: a level from 0 to 15 by how far it exceeds the ordinary load, and the excess."""
    load = float(np.median(counters))
    spread = 4 * np.sqrt(load + 1)
    excess = np.maximum(0.0, counters - load - spread)
    return np.minimum(15, np.ceil(np.log2(1 + excess / spread))).astype(np.uint8), np.where(excess > 0, counters - load, 0.0).astype(np.float32)


def prefix_match(n: int, excess: np.ndarray, percent: int) -> int:
    """The number of prefix shingles to require: the l of least estimated rows and verification."""
    least = n - (percent * n + 99) // 100
    best, at = 1, None
    run = np.cumsum(excess + BASE_RATE)
    l = 1  # noqa: E741
    while least + l <= n and l <= max(1, n // 8) and l < 1 << MATCH_BITS:
        cost = least + l + 2 * n * run[least + l - 1] / l
        if at is None or cost < at:
            best, at = l, cost
        l *= 2  # noqa: E741
    return best


def _ordered(w: Words, width: int, level: np.ndarray) -> list[np.ndarray]:
    """Each row's distinct shingles in the global order."""
    h, off = _shingles(w, width)
    key = (level[(h >> U(64 - COUNTERS.bit_length() + 1)).astype(np.int64)].astype(U) << U(60)) | (h >> U(4))
    out = []
    for i in range(w.hi - w.lo):
        x = np.sort(key[off[i] : off[i + 1]])
        out.append(x[np.concatenate([[True], x[1:] != x[:-1]])] if len(x) else x)
    return out


def _parity(flat: np.ndarray, off: np.ndarray, rows: int = 256) -> np.ndarray:
    """One row of BITS parity bits, as numbers of 64, for each set flat[off[i] : off[i + 1]]."""
    out = np.empty((len(off) - 1, BITS // 64), np.int64)
    for a in range(0, len(out), rows):
        z = min(a + rows, len(out))
        at = np.repeat(np.arange(z - a), np.diff(off[a : z + 1])) * BITS + (flat[off[a] : off[z]] % U(BITS)).astype(np.int64)
        odd = (np.bincount(at, minlength=(z - a) * BITS) & 1).astype(np.uint8)
        out[a:z] = np.packbits(odd.reshape(z - a, BITS), axis=1).view(np.int64)
    return out


def _profile(width: int, percent: int, sketched):
    """Rows (doc_id, th, text) -> (doc_id, th, n, fp1, fp2, meta, cold, end, QUADS, prefix).

    cold: prefix shingles of level 0; end: the place in the global order up to which the prefix holds all of the document's
    shingles of level 0, FAR where it holds every one of them; q: BITS bits, each the parity of the shingles that fall to it.
    """

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        level, excess = sketched.value
        shift = COUNTERS.bit_length() - 1
        for b in batches:
            for w in iter_words(*text_buffers(b.column(2)), fold=True):
                sets = _ordered(w, width, level)
                n, meta, take, cold = np.array([len(x) for x in sets]), [], [], []
                for x in sets:
                    c = ((x << U(4)) >> U(64 - shift)).astype(np.int64)
                    m = prefix_match(len(x), excess[c], percent) if len(x) else 0
                    rare = int(np.searchsorted(x, U(1 << 60)))
                    meta.append((len(x) << MATCH_BITS | m) << RARE_BITS | rare * ((1 << RARE_BITS) - 1) // max(1, len(x)))
                    take.append(x[: len(x) - (percent * len(x) + 99) // 100 + m])
                    cold.append(min(rare, len(take[-1])))
                flat = np.concatenate(sets)
                off = np.concatenate([[0], np.cumsum(n)])
                fp = []
                for salt in (3, 5):
                    c = np.zeros(len(flat) + 1, U)
                    np.cumsum(mix(flat * U(salt)), out=c[1:])
                    fp.append(signed(c[off[1:]] - c[off[:-1]]))
                size = np.array([len(x) for x in take])
                quads, wide = _parity(flat, off), n > 2 * BITS
                yield pa.RecordBatch.from_arrays(
                    [b.column(0).slice(w.lo, w.hi - w.lo), b.column(1).slice(w.lo, w.hi - w.lo), pa.array(n.astype(np.int32)), pa.array(fp[0]), pa.array(fp[1]), pa.array(meta, pa.int64()), pa.array(cold, pa.int32()), pa.array(np.where(size > np.array(cold), FAR, [int(x[-1]) & FAR if len(x) else 0 for x in take])), *(pa.array(quads[:, k], mask=wide) for k in range(len(QUADS))), pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(size)]).astype(np.int32)), pa.array(signed(np.concatenate(take))))],
                    ["doc_id", "th", "n", "fp1", "fp2", "meta", "cold", "end", *QUADS, "prefix"],
                )

    return run


def _sets(width: int, sketched, wanted):
    """Rows (doc_id, th, text) -> (rep, th, shingles) of those that the filter lets through."""

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        level, _ = sketched.value
        for b in batches:
            b = b.filter(pa.array(may_hold(wanted.value, b.column(0))))
            for w in iter_words(*text_buffers(b.column(2)), fold=True):
                sets = _ordered(w, width, level)
                yield pa.RecordBatch.from_arrays([b.column(0).slice(w.lo, w.hi - w.lo), b.column(1).slice(w.lo, w.hi - w.lo), lists(signed(np.concatenate(sets)), np.array([len(x) for x in sets]))], ["rep", "th", "shingles"])

    return run


def _verified(ws: Workspace, pairs: DataFrame, rows: DataFrame, reps: DataFrame, sketched, width: int, percent: int, name: str) -> DataFrame:
    """Those (u, v) of which the whole sets reach the similarity.

    Only the sets of documents that occur in a pair are made and moved: a filter of a fixed size shuts out
    nearly all others where the texts are read, and a join the rest.
    """
    pairs = ws.keep(pairs, f"{name}-pairs")
    ids = pairs.select(F.col("u").alias("rep")).union(pairs.select("v")).distinct()
    ids = ws.keep(reps.select("rep", F.col("rth").alias("th")).join(ids, "rep"), f"{name}-ids")
    made = rows.mapInArrow(_sets(width, sketched, filter_of(ids.select("rep"))), "rep long, th long, shingles array<long>")
    sets = ws.keep(made.join(ids, ["rep", "th"]).drop("th"), f"{name}-sets")
    left = pairs.join(sets.select(F.col("rep").alias("v"), F.col("shingles").alias("sv")), "v")
    both = left.join(sets.select(F.col("rep").alias("u"), F.col("shingles").alias("su")), "u")
    common = both.select("u", "v", F.size(F.array_intersect("su", "sv")).alias("common"), (F.size("su") + F.size("sv")).alias("total"))
    out = ws.keep(common.where(100 * F.col("common") >= percent * (F.col("total") - F.col("common"))).select("u", "v"), name)
    ws.drop(f"{name}-pairs", f"{name}-ids", f"{name}-sets")
    return out


def _open_pairs(live: DataFrame, percent: int) -> DataFrame:
    """(u, v): pairs of different components that no bound excludes; x is the smaller set and y the larger.

    What they share is counted over the pair's own prefixes. Of two documents, the one whose prefix ends first lacks
    nothing that the other's prefix could tell: its `dead` shingles, which no prefix outside its component holds, are missing
    from the other. So of any pair one is `rich`: its dead shingles leave enough for a link. Documents that
    merely share a passage are not, and are never paired with each other. Any two differ at least in as many shingles as their
    parity bits differ. Neither are two of a shingle's first component, so that
    a large component is no square.
    """
    short = {"rep": "id", "n": "n", "l": "l", "cold": "cold", "end": "end", "dead": "dead", "strict": "strict", "room": "room", "comp": "comp", "at": "at", "inner": "inner", "rich": "rich"}
    quads = [q for q in QUADS if q in live.columns]
    short |= {q: q for q in quads}
    rich = (100 + percent) * (F.col("n") - F.col("dead")) >= percent * F.ceil((100 + percent) * F.col("n") / 100)
    live = live.withColumn("inner", F.col("comp") == F.col("head")).withColumn("rich", rich)
    row = F.struct(*[F.col(c).alias(k) for c, k in short.items()])
    a, b = live.where("rich").select("s", row.alias("a"), F.col("inner").alias("ai")), live.select("s", row.alias("b"))
    smaller = F.struct("a.n", "a.id") < F.struct("b.n", "b.id")
    x, y = (lambda k: F.when(smaller, F.col(f"a.{k}")).otherwise(F.col(f"b.{k}"))), (lambda k: F.when(smaller, F.col(f"b.{k}")).otherwise(F.col(f"a.{k}")))
    frequent = F.shiftrightunsigned("s", 60) > 0
    total = percent * (F.col("a.n") + F.col("b.n"))
    # dead shingles leave too little
    least = F.least(F.col("a.n") - F.when(F.col("b.end") >= F.col("a.end"), F.col("a.dead")).otherwise(0), F.col("b.n") - F.when(F.col("a.end") >= F.col("b.end"), F.col("b.dead")).otherwise(0))
    # a frequent shingle in both prefixes: both are far, and if no rare one is shared, each lacks all those of the other
    fits = x("strict") & (y("room") >= x("n")) & (x("room") >= y("n"))
    differ = sum((F.bit_count(F.col(f"a.{q}").bitwiseXOR(F.col(f"b.{q}"))) for q in quads), F.lit(0))
    alike = F.coalesce(differ <= F.col("a.n") + F.col("b.n") - 2 * F.ceil(total / (100 + percent)), F.lit(True))
    possible = ((100 + percent) * least >= total) & alike & (~frequent | fits)
    # those of their common shingles that a pair needs lie this early in both, for what follows must suffice for the rest
    late = F.least("a.l", "b.l") - F.ceil(total / (100 + percent))
    early = (F.col("a.at") < F.col("a.n") + late) & (F.col("b.at") < F.col("b.n") + late)
    apart = early & (F.col("a.comp") != F.col("b.comp")) & (100 * x("n") >= percent * y("n")) & possible
    outer = a.where("NOT ai").join(b, "s").where(apart & (F.col("b.inner") | ~F.col("b.rich") | (F.col("a.id") < F.col("b.id"))))
    inner = a.where("ai").join(b.where("NOT b.inner AND NOT b.rich"), "s").where(apart)
    names = ("id", "n", "l", "cold", "end")
    met = outer.union(inner).select(frequent.alias("frequent"), *[x(k).alias(f"{k}x") for k in names], *[y(k).alias(f"{k}y") for k in names])
    met = met.groupBy("idx", "idy", "nx", "ny").agg(F.count_if(~F.col("frequent")).alias("rare"), F.count_if("frequent").alias("hot"), *[F.first(f"{k}{e}").alias(f"{k}{e}") for k in names[2:] for e in "xy"])
    # what of a pair's prefix of one side is rare and not shared is missing from the other side, if that is far
    need = F.ceil(percent * (F.col("nx") + F.col("ny")) / (100 + percent))
    enough = F.least("lx", "ly")
    end = {e: F.col(f"n{e}") - need + enough for e in "xy"}
    seen = {e: F.least(f"cold{e}", end[e]) for e in "xy"}
    lack = {e: F.when(F.col(f"end{o}") == FAR, seen[e] - F.col("rare") - F.col(f"cold{o}") + seen[o]).otherwise(0) for e, o in ("xy", "yx")}
    rest = F.least(end["x"] - seen["x"], end["y"] - seen["y"])
    kept = F.when(F.col("rare") > 0, (F.least(F.col("nx") - lack["x"], F.col("ny") - lack["y"]) >= need) & (F.col("rare") + rest >= enough)).otherwise(F.col("hot") >= enough)
    return met.where(kept).select(F.least("idx", "idy").alias("u"), F.greatest("idx", "idy").alias("v")).distinct()


def near_duplicates(docs: DataFrame, width: int = SHINGLE, percent: int = PERCENT) -> DataFrame:
    """(doc_id, th, n_shingles, component_id) for every row of docs; th is the text's hash."""
    spark = docs.sparkSession
    ship(spark)
    ws = Workspace(spark, "near")
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("th"), "text")
    sketched = spark.sparkContext.broadcast(levels(sketch(rows.select("text"), width)))  # a fixed 5 bytes a counter
    profile = ws.keep(rows.mapInArrow(_profile(width, percent, sketched), f"doc_id long, th long, n int, fp1 long, fp2 long, meta long, cold int, end long, {', '.join(f'{q} long' for q in QUADS)}, prefix array<long>"), "profile")
    plain = ws.keep(profile.drop("meta", "prefix"), "plain")

    # equal sets: one representative each
    some = "n > 0 AND doc_id IS NOT NULL"
    reps = plain.where(some).groupBy("fp1", "fp2", "n").agg(F.min(F.struct("doc_id", "th")).alias("r"))
    reps = ws.keep(reps.select("fp1", "fp2", "n", F.col("r.doc_id").alias("rep"), F.col("r.th").alias("rth")), "reps")
    chosen = reps.select(F.col("rep").alias("doc_id"), F.col("rth").alias("th"), "n")
    own = profile.where(some).select("doc_id", "th", "n", "meta", "prefix").join(chosen, ["doc_id", "th", "n"], "left_semi")

    # one row for each prefix shingle that two representatives share, with the hub of its star
    each = own.select(F.col("doc_id").alias("rep"), "n", "meta", F.posexplode("prefix").alias("at", "s"))
    place = F.expr(f"(cast(at AS long) << {PLACE_BITS}) div n")
    each = each.select("rep", "s", (F.shiftleft("meta", PLACE_BITS) + place).alias("meta"))
    hot = F.shiftrightunsigned("s", 60) > 0
    order = F.struct(F.shiftright("meta", PLACE_BITS).bitwiseAND((1 << RARE_BITS) - 1).alias("rare"), F.col("rep").alias("hub"))
    group = Window.partitionBy("s")
    cold = each.where(~hot).select("*", F.min(order).over(group)["hub"].alias("hub"), F.min("rep").over(group).alias("low"), F.max("rep").over(group).alias("high"))
    # frequent shingles are no window: their hubs are aggregated and joined
    hubs = each.where(hot).groupBy("s").agg(F.min(order)["hub"].alias("hub"), F.min("rep").alias("low"), F.max("rep").alias("high")).where("low < high")
    warm = each.where(hot).join(hubs, "s").select("rep", "meta", "s", "hub")
    shared = cold.where("low < high").select("rep", "meta", "s", "hub").union(warm)
    size, match = F.shiftright("meta", PLACE_BITS + MATCH_BITS + RARE_BITS).cast("int"), F.shiftright("meta", PLACE_BITS + RARE_BITS).bitwiseAND((1 << MATCH_BITS) - 1).cast("int")
    shared = ws.keep(shared.select("s", "rep", "hub", size.alias("n"), match.alias("l"), F.expr(f"cast(((meta & {(1 << PLACE_BITS) - 1}) * (meta >> {PLACE_BITS + MATCH_BITS + RARE_BITS}) + {(1 << PLACE_BITS) - 1}) >> {PLACE_BITS} AS int)").alias("at")), "shared")

    # stars: where much of the prefix agrees with a hub
    star = shared.where("rep <> hub").groupBy("hub", "rep").agg(F.count(F.lit(1)).alias("k"), F.first("n").alias("n"), F.first("l").alias("l"))
    least = F.col("n") - F.floor((percent * F.col("n") + 99) / 100) + F.col("l")
    strong = ws.keep(star.where(3 * F.col("k") >= least).select(F.col("hub").alias("u"), F.col("rep").alias("v")), "strong")

    ws.drop("profile")
    links = _verified(ws, strong, rows, reps, sketched, width, percent, "links0")
    comp = ws.keep(components(ws, links, "c0"), "comp0")

    # What is left: pairs of different components, on the shingles that prefixes of two components hold. `cold`: a document's rare
    # prefix shingles; `dead`: those of them that no prefix outside its component holds.
    # Two texts of one id and size (never so in sound tables) are told nothing about: no bound holds for them.
    at = shared.select("s", "rep", "n", "l", "at").join(comp.select(F.col("node").alias("rep"), "comp"), "rep", "left").withColumn("comp", F.coalesce("comp", "rep"))
    apart = ws.keep(at.groupBy("s").agg(F.min("comp").alias("head"), F.max("comp").alias("tail")).where("head < tail").drop("tail"), "apart")
    at = ws.keep(at.join(apart, "s"), "at")
    alive = at.groupBy("rep", "n").agg(F.count_if(F.shiftrightunsigned("s", 60) == 0).alias("alive"))
    alone = F.count(F.lit(1)) == 1
    own = plain.where(some).join(chosen, ["doc_id", "th", "n"], "left_semi")
    facts = own.groupBy(F.col("doc_id").alias("rep"), "n").agg(F.when(alone, F.min("cold")).otherwise(0).alias("cold"), F.when(alone, F.min("end")).otherwise(-1).alias("end"), alone.alias("alone"), *[F.when(alone, F.min(q)).alias(q) for q in QUADS]).join(alive, ["rep", "n"])
    facts = facts.select("rep", "n", "end", "cold", F.when(F.col("alone"), F.col("cold") - F.col("alive")).otherwise(0).alias("dead"), *QUADS)
    strict = (100 + percent) * (F.col("n") - F.col("cold")) >= 2 * percent * F.col("n")
    room = F.floor((100 + percent) * (F.col("n") - F.col("cold")) / percent) - F.col("n")
    hot = F.shiftrightunsigned("s", 60) > 0
    live = ws.keep(at.join(facts, ["rep", "n"]).withColumn("strict", strict).withColumn("room", room), "live")
    ws.drop("apart", "at")
    least = live.where(strict & hot).groupBy("s").agg(F.min("n").alias("least"))
    ws.drop("shared", "strong", "comp0", "c0-edges")
    # of a pair that has but frequent shingles in common, x has few rare ones (`strict`) and y has `room` for a set of its size
    fits = live.where(~hot).unionByName(live.where(hot).join(least, "s", "left").where(F.col("strict") | (F.col("room") >= F.col("least"))).drop("least"))
    more = _verified(ws, _open_pairs(fits, percent), rows, reps, sketched, width, percent, "links1")
    final = ws.keep(components(ws, links.union(more), "c1"), "comp1")
    ws.drop("live", "links0", "links1", "c1-edges")

    classes = reps.join(final, reps["rep"] == final["node"], "left").select("fp1", "fp2", "n", F.coalesce("comp", "rep").alias("comp"))
    own_class = plain.select("doc_id", "th", "n", "fp1", "fp2").join(classes, ["fp1", "fp2", "n"], "left")
    own = F.when(F.col("doc_id").isNotNull(), F.coalesce("comp", "doc_id"))
    return own_class.select("doc_id", "th", F.col("n").cast("long").alias("n_shingles"), own.alias("component_id"))


def op7(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents").select("doc_id", "text")).drop("th")


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group stays, that with the smallest id; documents without shingles stay too."""
    gone = near_duplicates(docs).where("component_id < doc_id").select(F.col("doc_id").alias("__id"), F.col("th").alias("__th")).distinct()
    kept = docs.join(gone, (docs["doc_id"] == gone["__id"]) & (F.xxhash64(docs["text"]) == gone["__th"]), "left_anti")
    return kept.select(*docs.columns)


_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
SQL = f"""
WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all({_LOWER}, '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
sh AS (SELECT DISTINCT doc_id, hash(array_to_string(w[p : p + 4], ' ')) AS s
       FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 3, 2))) AS p FROM d WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM sh GROUP BY doc_id),
df AS (SELECT s FROM sh GROUP BY s HAVING count(*) > 1),
m AS (SELECT sh.* FROM sh JOIN df USING (s)),
pairs AS (SELECT a.doc_id AS u, b.doc_id AS v, count(*) AS k FROM m a JOIN m b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY ALL),
links AS (SELECT u, v FROM pairs JOIN n x ON x.doc_id = u JOIN n y ON y.doc_id = v WHERE 100 * k >= 75 * (x.n + y.n - k)),
both_ways AS (SELECT u, v FROM links UNION ALL SELECT v, u FROM links),
reach AS (SELECT u, v FROM both_ways UNION SELECT reach.u, b.v FROM reach JOIN both_ways b ON reach.v = b.u)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, least(d.doc_id, coalesce(r.low, d.doc_id)) AS component_id
FROM d LEFT JOIN n USING (doc_id) LEFT JOIN (SELECT u, min(v) AS low FROM reach GROUP BY u) r ON r.u = d.doc_id
"""
