"""Exact Jaccard join on word shingles with count-vector R-trees.

A text's set holds the hashes of its distinct shingles. Two sets can only reach the threshold if they share an
element among the first n - ceil(t n) + 1 in a common total order. The order here is by hash, but shingles seen to repeat come last: those
that occur again within a stretch of the table, and those that a first round by hash alone finds in two texts. They
are held in a bit table of fixed size; as that is a function of the shingle, the order stays a common one, and decides the cost only. Texts that share such an element meet in blocks:

1. every text that meets another takes part once, at the home named by its first repeated shingle (linked texts at a
   second one too), in groups of bounded size whose links are found there and joined up at once;
2. blocks of texts from different components are searched on the count vectors alone, which leaves the groups of texts that
   candidate pairs connect; the same group out of several blocks is one group. Their sets are fetched
   and their links verified where the group is.

Every search is an R-tree's (``count_tree``): shingles are hashed into groups, the counts per group are a point, and the sum of the
smaller coordinates bounds the overlap. What leaves a search is never pairs, but memberships and at most one link fewer than
there are members. Pairs already connected are not looked at, so the result are components, not the list of all links.

Identical sets are one text throughout. Links and components are never gathered in one place.

Null texts and texts without a word have the empty set: size 0, linked with nothing, their own component. Repeated rows
of an id count as one member of the component with the same result each. A null id keeps a null component
unless its set is shared. An empty table gives an empty result. Long texts are hashed by stretches. Columns other than the two
named ones never enter the plan.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import cut, discard, ship
from .common import in_blocks, row_blocks, tidy, utf8_view
from .components import components
from .count_tree import DEN, NUM, candidate_groups, count_vector, groups_for, joining_links

BLANK = np.isin(np.arange(256), [0x20, 9, 10, 11, 12, 13])
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
_rng = np.random.default_rng(20)
BYTE_KEY = _rng.integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
STEP, JOIN = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xD6E8FEB86659FD93)
STRETCH = 1 << 20  # bytes of text hashed at once


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser."""
    x = (x ^ x >> np.uint64(30)) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ x >> np.uint64(27)) * np.uint64(0x94D049BB133111EB)
    return x ^ x >> np.uint64(31)


def word_hashes(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(hash of every word, where each text's words begin)."""
    blank = BLANK[data]
    first = np.zeros(len(data) + 1, bool)
    first[offsets] = True
    opens = ~blank
    at = np.flatnonzero(opens)
    opens[1:] &= blank[:-1] | first[1:-1]
    starts = np.flatnonzero(opens)
    if not len(starts):
        return np.zeros(0, np.uint64), np.zeros(len(offsets), np.int64)
    place = at - starts[(np.cumsum(opens) - 1)[at]]
    power = np.multiply.accumulate(np.r_[np.uint64(1), np.full(int(place.max()), STEP, np.uint64)])
    part = BYTE_KEY[LOWER[data[at]]] * power[place]
    return mixed(np.add.reduceat(part, np.searchsorted(at, starts))), np.searchsorted(starts, offsets)


def long_word_hashes(data: np.ndarray) -> np.ndarray:
    """The same of one long text, by stretches that end at a blank."""
    out, a = [], 0
    while a < len(data):
        b = min(a + STRETCH, len(data))
        while b < len(data) and not (blank := BLANK[data[b : b + STRETCH]]).any():
            b += len(blank)
        b = b + int(blank.argmax()) if b < len(data) else b
        out.append(word_hashes(data[a:b], np.array([0, b - a]))[0])
        a = b
    return np.concatenate(out)


def shingle_sets(data: np.ndarray, offsets: np.ndarray, words: int = 5) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of every text."""
    if not len(data):
        return [np.zeros(0, np.uint64)] * (len(offsets) - 1)
    if len(offsets) == 2 and len(data) > STRETCH:
        word = long_word_hashes(data)
        bounds = np.array([0, len(word)])
    else:
        word, bounds = word_hashes(data, offsets)
    h = np.zeros(max(len(word) - words + 1, 0), np.uint64)
    for k in range(words):
        h *= JOIN
        h += word[k : k + len(h)]
    h = mixed(h)
    out = []
    for a, b in zip(bounds[:-1].tolist(), bounds[1:].tolist()):
        if b - a >= words:
            s = np.sort(h[a : b - words + 1])
            out.append(s[np.r_[True, s[1:] != s[:-1]]])
        elif b > a:
            short = np.array([b - a], np.uint64)
            for k in range(a, b):
                short = mixed(short * JOIN ^ word[k : k + 1])
            out.append(short)
        else:
            out.append(np.zeros(0, np.uint64))
    return out


def signature(s: np.ndarray) -> int:
    return int.from_bytes(hashlib.blake2b(s.tobytes(), digest_size=8).digest(), "little", signed=True)


def prefix_length(n: int) -> int:
    return n - -(-n * NUM // DEN) + 1


def _sets_of(batches, words):
    """(ids, set of each text) of Arrow batches (id, text)."""
    for batch in tidy(batches):
        data, offsets = utf8_view(batch.column(1))
        for i, j in row_blocks(offsets, STRETCH):
            yield batch.column(0).slice(i, j - i), shingle_sets(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i], words)


def profile(docs: DataFrame, words: int, batch_size: int = 1 << 20) -> DataFrame:
    """Rows of two kinds: (doc_id, n, sig) of each text, and (token, n) of shingles that occur again within a stretch."""

    def run(batches):
        held, size = [], 0

        def frequent():
            every = np.sort(np.concatenate(held))
            at = np.flatnonzero(np.r_[True, every[1:] != every[:-1]])
            n = np.diff(np.r_[at, len(every)])
            keep = n >= 2
            k = int(keep.sum())
            return pa.record_batch([pa.nulls(k, pa.int64()), pa.array(n[keep]), pa.nulls(k, pa.int64()), pa.array(every[at[keep]].view(np.int64))], names=["doc_id", "n", "sig", "token"])

        for ids, sets in _sets_of(batches, words):
            n = np.array([len(s) for s in sets], np.int64)
            sig = pa.array([signature(s) if len(s) else None for s in sets], pa.int64())
            yield pa.record_batch([ids, pa.array(n), sig, pa.nulls(len(n), pa.int64())], names=["doc_id", "n", "sig", "token"])
            held += [s for s in sets if len(s)]
            size += int(n.sum())
            if size >= batch_size:
                yield frequent()
                held, size = [], 0
        if held:
            yield frequent()

    return docs.mapInArrow(run, "doc_id long, n long, sig long, token long")


def tokens_of(docs: DataFrame, repeated, words: int, named=None) -> DataFrame:
    """(token, sig): the first elements of every distinct set, in the order of (repeated, hash); ``repeated`` is a bit table
    or None. With ``named``, another one, only the elements that it names. Copies within a task give their rows once."""

    def run(batches):
        last, seen = repeated.value if repeated else None, set()
        wanted = named.value if named else None
        for _, sets in _sets_of(batches, words):
            tokens, sigs = [], []
            for s in sets:
                if not len(s) or (sig := signature(s)) in seen:
                    continue
                if len(seen) < 65_536:  # only saves rows: repeated ones are dropped later
                    seen.add(sig)
                p = prefix_length(len(s))
                if last is not None:
                    late = in_table(last, s)
                    cold = s[~late]
                    t = cold[:p] if len(cold) >= p else np.r_[cold, s[late][: p - len(cold)]]
                else:
                    t = s[:p]
                if wanted is not None:
                    t = t[in_table(wanted, t)]
                tokens.append(t)
                sigs.append(sig)
            if tokens:
                k = [len(t) for t in tokens]
                yield pa.record_batch([pa.array(np.concatenate(tokens).view(np.int64)), pa.array(np.repeat(np.array(sigs, np.int64), k))], names=["token", "sig"])

    return docs.mapInArrow(run, "token long, sig long")


def sets_table(docs: DataFrame, wanted, repeated, bits: int, words: int) -> DataFrame:
    """(sig, n, home, other_home, elements, counts) of the texts whose id passes the filter ``wanted``."""

    def run(batches):
        words_of_filter, table, seen = wanted.value, repeated.value, set()
        for batch in tidy(batches):
            ids = batch.column(0)
            keys = filter_slots(ids.fill_null(0).to_numpy(zero_copy_only=False), bits)
            hit = (words_of_filter[keys >> 6] >> (keys & 63).astype(np.uint64) & np.uint64(1)).astype(bool)
            part = batch.filter(pa.array(hit))
            for _, sets in _sets_of([part], words):
                kept, sigs = [], []
                for s in sets:
                    if len(s) and (sig := signature(s)) not in seen:
                        if len(seen) < 65_536:  # only saves rows
                            seen.add(sig)
                        kept.append(s)
                        sigs.append(sig)
                if kept:
                    yield pa.record_batch(
                        [
                            pa.array(sigs, pa.int64()),
                            pa.array([len(s) for s in kept], pa.int32()),
                            *map(pa.array, np.array([homes_of(table, s) for s in kept], np.uint64).view(np.int64).T.copy()),
                            pa.array([s.tobytes() for s in kept], pa.binary()),
                            pa.array([narrow(count_vector(s, groups_for(len(s)))) for s in kept], pa.binary()),
                        ],
                        names=["sig", "n", "home", "other_home", "elements", "counts"],
                    )

    return docs.mapInArrow(run, "sig long, n int, home long, other_home long, elements binary, counts binary")


def narrow(v: np.ndarray) -> bytes:
    """Counts as bytes, one each where that is enough."""
    return v.astype(np.uint8).tobytes() if v.max() < 256 else b"\0" + v.astype(np.uint32).tobytes()  # odd length: wide counts


def widened(raw: bytes) -> np.ndarray:
    return np.frombuffer(raw, np.uint32, offset=1) if len(raw) % 2 else np.frombuffer(raw, np.uint8)


def filter_slots(ids: np.ndarray, bits: int) -> np.ndarray:
    return (mixed(ids.astype(np.int64).view(np.uint64)) >> np.uint64(64 - bits)).astype(np.int64)


def id_filter(ids: DataFrame, column: str, bits: int) -> np.ndarray:
    """A bit table of fixed size (2 ** bits) over ids: never misses one, lets some others through."""

    def run(batches):
        for batch in batches:
            slot = filter_slots(batch.column(0).fill_null(0).to_numpy(zero_copy_only=False), bits)
            bit = (np.uint64(1) << (slot & 63).astype(np.uint64)).view(np.int64)
            yield pa.record_batch([pa.array(slot >> 6), pa.array(bit)], names=["word", "bit"])

    return bit_table(ids.select(F.col(column).cast("long").alias("id")).mapInArrow(run, "word long, bit long"), bits)


def bit_table(rows: DataFrame, bits: int) -> np.ndarray:
    """2 ** bits bits from rows (word, bit); at most 2 ** (bits - 6) aggregated words reach the driver."""
    got = rows.groupBy("word").agg(F.bit_or("bit").alias("bit")).toArrow()
    out = np.zeros(1 << (bits - 6), np.uint64)
    out[got.column("word").to_numpy()] = got.column("bit").to_numpy().view(np.uint64)
    return out


def token_table(tokens: DataFrame, bits: int) -> np.ndarray:
    return bit_table(tokens.selectExpr(f"shiftrightunsigned(token & {(1 << bits) - 1}L, 6) AS word", "shiftleft(1L, cast(token & 63 AS int)) AS bit"), bits)


def in_table(table: np.ndarray, tokens: np.ndarray) -> np.ndarray:
    slot = tokens & np.uint64(64 * len(table) - 1)
    return (table[(slot >> np.uint64(6)).astype(np.int64)] >> (slot & np.uint64(63)) & np.uint64(1)).astype(bool)


def homes_of(table: np.ndarray, s: np.ndarray) -> tuple[np.uint64, np.uint64]:
    """The first and the last repeated element of a set (else its first and last): near-equal sets mostly share one of them."""
    late = in_table(table, s)
    return s[late.argmax()], s[len(s) - 1 - late[::-1].argmax()]


def grouped(batches, keys: int):
    """Tables of rows with equal first ``keys`` columns, from batches in which equal keys stand together."""
    held: list[pa.RecordBatch] = []
    last = None
    for batch in batches:
        if not batch.num_rows:
            continue
        cols = [batch.column(k).to_numpy(zero_copy_only=False) for k in range(keys)]
        change = np.zeros(batch.num_rows - 1, bool)
        for c in cols:
            change |= c[1:] != c[:-1]
        edge = np.r_[0, np.flatnonzero(change) + 1, batch.num_rows]
        for a, b in zip(edge[:-1].tolist(), edge[1:].tolist()):
            key = tuple(c[a] for c in cols)
            if last is not None and key != last:
                yield held
                held = []
            last = key
            held.append(batch.slice(a, b - a))
    if held:
        yield held


def first_rows(t: pa.Table, key: int) -> pa.Table:
    """One row for each value of column ``key``."""
    values = t.column(key).to_numpy()
    at = np.unique(values, return_index=True)[1]
    return t if len(at) == len(values) else t.take(pa.array(np.sort(at)))


def block_groups(batches):
    """Of every block (token, part, sig, component, n, counts; equal (token, part) stand together) the texts that candidate
    pairs from different components connect: rows (f, leader, sig), f naming the group by its members, leader its first."""
    f, leader, members = [], [], []
    names = ["f", "leader", "sig"]
    for tables in grouped(batches, 2):
        if sum(t.num_rows for t in tables) < 2:
            continue
        t = first_rows(pa.Table.from_batches(tables), 2)
        sig, comp, n = t.column(2).to_numpy(), t.column(3).to_numpy(), t.column(4).to_numpy().astype(np.int64)
        if (comp == comp[0]).all():
            continue
        order = np.argsort(sig, kind="stable")
        sig, comp, n = sig[order], comp[order], n[order]
        counts = t.column(5).to_pylist()
        group = candidate_groups(n, [widened(counts[k]) for k in order.tolist()], comp)
        for root in np.unique(group[group != np.arange(len(group))]).tolist():
            mine = sig[group == root]
            f += [signature(mine)] * len(mine)
            leader += [int(sig[root])] * len(mine)
            members += mine.tolist()
        if len(f) > 1 << 15:
            yield pa.record_batch([pa.array(f), pa.array(leader), pa.array(members)], names=names)
            f, leader, members = [], [], []
    if f:
        yield pa.record_batch([pa.array(f), pa.array(leader), pa.array(members)], names=names)


def group_links(batches, only_new: bool):
    """Links that join up every group (two keys, sig, component, n, elements, counts; equal keys stand together). Rows: the two
    components of each link, or else every linked text with the smallest text it is connected to."""
    for tables in grouped(batches, 2):
        if sum(t.num_rows for t in tables) < 2:
            continue
        t = first_rows(pa.Table.from_batches(tables), 2)
        sig, comp, n = t.column(2).to_numpy(), t.column(3).to_numpy(), t.column(4).to_numpy().astype(np.int64)
        if (comp == comp[0]).all():
            continue
        sets = [np.frombuffer(x.as_buffer(), np.uint64) for x in t.column(5)]
        links, label = joining_links(n, [widened(x) for x in t.column(6).to_pylist()], sets, comp)
        if not links:
            continue
        i, j = np.array(links).T
        if only_new:
            yield pa.record_batch([pa.array(comp[i]), pa.array(comp[j])], names=["a", "b"])
        else:  # rows are in the order of sig, so a label is the row of the smallest
            at = np.unique(np.r_[i, j])
            yield pa.record_batch([pa.array(sig[at]), pa.array(sig[label[at]])], names=["sig", "component"])


def join(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 5, group: int = 512, split: int = 2048, table_bits: int = 27, filter_bits: int = 25) -> DataFrame:
    """doc_id, n_shingles, component_id of every row.

    ``group``: texts per local group; ``split``: weight of a block (a row counts 1 and as much again for each 512 shingles)
    beyond which it is dealt out in pairs of parts;
    ``table_bits`` and ``filter_bits``: sizes of the bit tables of repeated shingles and of ids that are broadcast (a fuller
    table costs work, not links).
    """
    sc = ship(df.sparkSession).sparkContext
    docs = df.selectExpr(f"cast(`{id_col}` as long) as doc_id", f"cast(`{text_col}` as string) as text")
    seen = cut(profile(docs, words))
    texts = seen.where("token is null").select("doc_id", "n", "sig")
    members = texts.where("sig is not null").groupBy("sig").agg(F.min("doc_id").alias("first_id"))

    # shingles that repeat, and the texts that meet under the order that puts them last
    again = seen.where("token is not null").select("token")
    once = tokens_of(docs, None, words).select("token").groupBy("token").agg(F.count("*").alias("_n")).where("_n > 1").select("token")
    repeated = sc.broadcast(token_table(again.union(once), table_bits))
    often = tokens_of(docs, repeated, words).groupBy("token").agg(F.min("sig").alias("_lo"), F.max("sig").alias("_hi"))
    often = cut(often.where("_lo < _hi").select("token"))
    named = sc.broadcast(token_table(often, table_bits))
    shared = cut(tokens_of(docs, repeated, words, named).join(often, "token", "left_semi").distinct())
    named.destroy()
    discard(often)
    wanted = sc.broadcast(id_filter(shared.select("sig").distinct().join(members, "sig"), "first_id", filter_bits))
    sets = cut(sets_table(docs, wanted, repeated, filter_bits, words))  # what the filter lets through besides finds no partner below
    repeated.destroy()  # what was made with them is written
    wanted.destroy()

    # 1. local links: each set once, at its home
    def dealt(rows: DataFrame, key: str, salt: int) -> DataFrame:
        """Rows clustered by (home, part); a home of more than ``group`` texts is dealt out in parts."""
        crowded = cut(rows.groupBy(key).agg(F.count("*").alias("_n")).where(F.col("_n") > group))
        crowded = F.broadcast(crowded) if crowded.count() <= 100_000 else crowded
        part = F.when(F.col("_n").isNull(), F.lit(0).cast("long")).otherwise(F.pmod(F.xxhash64("sig", F.lit(salt)), F.ceil(F.col("_n") / group)).cast("long"))
        rows = rows.join(crowded, key, "left").select(F.col(key).alias("home"), part.alias("part"), "sig", "component", "n", "elements", "counts")
        return rows.repartition("home", "part").sortWithinPartitions("home", "part", "sig")

    comp = cut(dealt(sets.withColumn("component", F.col("sig")), "home", 0).mapInArrow(lambda batches: group_links(batches, False), "sig long, component long"))
    # linked texts once more at their other home, dealt anew, so that components of one family meet
    rows = cut(_only(sets, comp.select("sig"), filter_bits - 2, "other_home").join(comp, "sig"))
    comp_before = comp
    met = cut(dealt(rows, "other_home", 1).mapInArrow(lambda batches: group_links(batches, True), "a long, b long"))
    if not met.isEmpty():
        comp = cut(_merged(comp, components(met)))
        discard(comp_before)
    discard(rows, met)

    # 2. texts from different components in all blocks; blocks of the same texts are one block
    own = sets.select("sig", "n").dropDuplicates(["sig"]).join(comp, "sig", "left").withColumn("component", F.coalesce("component", "sig"))
    every = shared.join(own, "sig")
    meet = every.groupBy("token").agg(
        F.min("component").alias("_lo"), F.max("component").alias("_hi"), F.bit_xor(F.xxhash64("sig")).alias("_f"), F.bit_xor(F.xxhash64("sig", F.lit(1))).alias("_g"),
        F.count("*").alias("_rows"), F.sum(1 + F.col("n") / 512).alias("_weight"),
    )
    meet = meet.where("_lo < _hi").groupBy("_f", "_g", "_rows").agg(F.min(F.struct("token", "_weight")).alias("_t")).select("_t.*")
    parts = F.ceil(F.col("_weight") / (split // 2)).cast("long")
    whole = F.col("_weight") <= split
    blocks = every.join(meet, "token").withColumn("_parts", parts).withColumn("_own", F.pmod(F.xxhash64("sig"), parts))
    blocks = blocks.join(sets.select("sig", "counts"), "sig")
    blocks = blocks.withColumn("_other", F.explode(F.when(whole, F.array(F.lit(0).cast("long"))).otherwise(F.sequence(F.lit(0).cast("long"), F.col("_parts") - 1))))
    low, high = F.least("_own", "_other"), F.greatest("_own", "_other")
    blocks = blocks.select("token", F.when(whole, F.lit(0).cast("long")).otherwise(low * F.col("_parts") + high).alias("part"), "sig", "component", "n", "counts")
    groups = cut(blocks.repartition("token", "part").sortWithinPartitions("token", "part").mapInArrow(block_groups, "f long, leader long, sig long").distinct())
    discard(shared)
    final = members.join(comp, "sig", "left").withColumn("component", F.coalesce("component", "sig"))
    if not groups.isEmpty():
        # groups of one leader are mostly parts of one family: they become one group where that stays small
        joint = groups.select("leader", "sig").distinct()
        small = joint.groupBy("leader").agg(F.count("*").alias("_n")).where(F.col("_n") <= split // 2).select("leader")
        alone = groups.join(small, "leader", "left_anti").select("leader", "f", "sig")
        dealt_out = cut(joint.join(small, "leader").select("leader", F.lit(0).cast("long").alias("f"), "sig").unionByName(alone))
        rows = dealt_out.join(_only(sets, groups.select("sig"), filter_bits - 2).join(comp, "sig", "left").withColumn("component", F.coalesce("component", "sig")), "sig")
        rows = rows.select("leader", "f", "sig", "component", "n", "elements", "counts").repartition("leader", "f").sortWithinPartitions("leader", "f", "sig")
        links = cut(rows.mapInArrow(lambda batches: group_links(batches, True), "a long, b long"))
        discard(dealt_out)
        if not links.isEmpty():
            final = _merged(final, components(links))

    smallest = final.groupBy("component").agg(F.min("first_id").alias("component_id"))
    of_sig = cut(final.join(smallest, "component").select("sig", "component_id"))
    discard(sets, comp, groups)
    linked = texts.where("sig is not null").join(of_sig, "sig").select("doc_id", F.col("n").alias("n_shingles"), "component_id")
    return linked.unionByName(texts.where("sig is null").select("doc_id", F.col("n").alias("n_shingles"), F.col("doc_id").alias("component_id")))


def _merged(rows: DataFrame, comp: DataFrame) -> DataFrame:
    """``rows`` with a component column whose values are joined up by ``comp`` (node, component)."""
    joined = rows.join(comp.select(F.col("node").alias("component"), F.col("component").alias("_joined")), "component", "left")
    return joined.withColumn("component", F.coalesce("_joined", "component")).select(*rows.columns)


def _only(sets: DataFrame, sigs: DataFrame, bits: int, *more: str) -> DataFrame:
    """The sets of the given signatures (and a few others): only they are moved to be compared."""
    named = sets.sparkSession.sparkContext.broadcast(id_filter(sigs, "sig", bits))

    def run(batches):
        table = named.value
        for batch in batches:
            slot = filter_slots(batch.column(0).to_numpy(), bits)
            yield batch.filter(pa.array((table[slot >> 6] >> (slot & 63).astype(np.uint64) & np.uint64(1)).astype(bool)))

    kept = sets.select("sig", "n", "elements", "counts", *more)
    return kept.mapInArrow(run, kept.schema)


def keep_one(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", filter_bits: int = 25, **options) -> DataFrame:
    """The rows of ``df`` without near duplicates: of each component the row of the smallest id stays.

    The ids to go are held in a bit table. Rows it doesn't name stay where they are; only those it names are joined with the
    ids to go, which lets the few it names wrongly stay too. So texts that stay are not shuffled, and the table is scanned once for each of the two.
    """
    ship(df.sparkSession)
    gone = cut(join(df, id_col, text_col, **options).where("doc_id <> component_id").select(F.col("doc_id").alias("_gone")).distinct())
    named = df.sparkSession.sparkContext.broadcast(id_filter(gone, "_gone", filter_bits))
    text = df.columns.index(text_col)  # no table may be named in what the workers get

    def split(batches):
        table = named.value
        for batch in in_blocks(batches, text):
            ids = batch.column(batch.schema.get_field_index(id_col))
            slot = filter_slots(ids.fill_null(0).to_numpy(zero_copy_only=False), filter_bits)
            hit = (table[slot >> 6] >> (slot & 63).astype(np.uint64) & np.uint64(1)).astype(bool)
            yield pa.record_batch([*batch.columns, pa.array(hit)], names=[*batch.schema.names, "_named"])

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema.fields)
    marked = df.mapInArrow(split, fields + ", _named boolean")
    stay = marked.where("not _named").select(*df.columns)
    return stay.unionByName(marked.where("_named").join(gone, F.col(id_col) == F.col("_gone"), "left_anti").select(*df.columns))
