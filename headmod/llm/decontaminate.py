"""Benchmark decontamination by spaced seeds.

A mask marks which of a window's tokens count; windows that agree on those tokens
meet by hash. Each meeting fixes a diagonal (text position minus item position), around which tokens are compared
one by one, so substituted tokens are tolerated.

Test items of at most ``broadcast_chars`` characters (counted) are a broadcast hash join: one Arrow pass over whole
texts, no shuffle. More are a shuffled hash join in one pass as well: a filter of bounded size is broadcast in place of
the items, the few masked windows of texts that pass it are joined to the items' on hash and mask, with the tokens around
them, and verified. Both give the same rows.

The masks cover the rule: every pattern of a window that the rule accepts holds at least one of them, so no overlap is
lost, whichever tokens differ.

Null or empty texts and items match nothing; an empty table gives no rows. Items shorter than the window are held to
the same share of their own tokens, by masks made for their length. Texts of any length are read whole. Repeated rows are
each reported; items that repeat an identifier are compared each. A null key is kept as it is. Other columns are not read.
"""

from __future__ import annotations

import hashlib
import itertools
import math
import re
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from headmod.llm.common import hot_keys, read_table, saved, sliced, split_join, unused

#: Masks of 6 tokens that meet every pattern of at least 12 equal tokens in 16 (``covering_masks(16, 12)`` gives them).
MASKS = ("11101011", "11001000111", "110100010011", "1101001011", "11100000001011", "110001111")
MOST_PATTERNS, MOST_MASKS, MOST_WEIGHT = 20_000, 6, 6
TOKEN = re.compile(r"\w+")
SCHEMA = "item_id long, item_tokens long, matched_tokens long, similarity double, first_token long, last_token long"


def tokens(text: str | None) -> list[str]:
    return TOKEN.findall((text or "").lower())


def uncovered(n: int, least: int, masks) -> np.ndarray:
    """The patterns (bits of unequal tokens) of ``n`` tokens with ``least`` equal ones that hold no mask at any offset."""
    left = np.array([sum(1 << p for p in c) for c in itertools.combinations(range(n), n - least)], np.int64)
    for mask in masks:
        bits = sum(1 << i for i, c in enumerate(mask) if c == "1")
        for o in range(n - len(mask) + 1):
            left = left[left & (bits << o) != 0]
    return left


@lru_cache(maxsize=256)
def covering_masks(n: int, least: int) -> tuple[str, ...]:
    """Few masks of which every window of ``n`` tokens with at least ``least`` equal ones holds one, chosen greedily.

    The weight is the largest up to ``MOST_WEIGHT`` for which ``MOST_MASKS`` suffice. Where the patterns are too many to
    enumerate, the mask is the run of equal tokens that must be left between so few unequal ones.
    """
    least = max(1, least)
    run = "1" * -(-least // (n - least + 1))
    if math.comb(n, least) > MOST_PATTERNS:
        return (run,)
    for weight in range(min(MOST_WEIGHT, least), len(run), -1):
        made = [{0, *mid, span - 1} for span in range(weight, n + 1) for mid in itertools.combinations(range(1, span - 1), max(0, weight - 2))]
        names = ["".join("01"[i in m] for i in range(max(m) + 1)) for m in made]
        if len(names) > 4000:
            names = [names[i] for i in np.random.default_rng(1).permutation(len(names))[:4000]]
        chosen: list[str] = []
        left = uncovered(n, least, chosen)
        while len(left) and len(chosen) < MOST_MASKS:
            best = (len(left), "")
            for name in names:
                bits, rest = sum(1 << i for i, c in enumerate(name) if c == "1"), left
                for o in range(n - len(name) + 1):
                    rest = rest[rest & (bits << o) != 0]
                best = min(best, (len(rest), name), key=lambda x: x[0])
            if not best[1]:
                break
            chosen.append(best[1])
            left = uncovered(n, least, chosen)
        if not len(left):
            return tuple(chosen)
    return (run,)


def least_equal(n: int, window: int, share: float) -> int:
    """Equal tokens that a window of an item of ``n`` tokens needs."""
    return max(1, math.ceil(share * min(n, window)))


class SeedIndex:
    """Hashes of all masked windows of a block of items, with their places."""

    def __init__(self, items: list[tuple], masks=None, seed: int = 11, window: int = 16, share: float = 0.75):
        self.vocab: dict[str, int] = {}
        self.window = window
        self.ids = [i for i, _ in items]
        self.items = [np.array([self.vocab.setdefault(t, len(self.vocab) + 1) for t in tokens(x)], np.int64) for _, x in items]
        lengths = sorted({min(len(x), window) for x in self.items if len(x)})
        uses: dict[str, set[int]] = {}
        for n in lengths:
            for m in masks if masks and n == window else covering_masks(n, least_equal(n, window, share)):
                uses.setdefault(m, set()).add(n)
        self.masks = [np.flatnonzero([c == "1" for c in m]) for m in uses]
        self.spans = [len(m) for m in uses]
        self.weights = np.random.default_rng(seed).integers(1, 2**63, (len(self.masks), max(self.spans, default=1)), np.uint64) | np.uint64(1)
        hashes, item, place = [], [], []
        for m, own in enumerate(uses.values()):
            for k, x in enumerate(self.items):
                if min(len(x), window) not in own:
                    continue
                h = self.hashes(x, m)
                hashes.append(h)
                item.append(np.full(len(h), k))
                place.append(np.arange(len(h)))
        joined = [np.concatenate(a) if a else np.zeros(0, t) for a, t in ((hashes, np.uint64), (item, np.int64), (place, np.int64))]
        order = np.argsort(joined[0], kind="stable")
        self.hash, self.item, self.place = (a[order] for a in joined)
        self.table = np.zeros(1 << 20, bool)
        self.table[self.slot(self.hash)] = True
        gap = np.full(window, -1, np.int64)  # no token of a text; keeps the items apart
        self.joined = np.concatenate([gap, *(part for x in self.items for part in (x, gap))])
        self.base = window + np.cumsum([0, *(len(x) + window for x in self.items[:-1])]).astype(np.int64)
        self.least = np.array([least_equal(len(x), window, share) for x in self.items], np.int64)

    @staticmethod
    def slot(h: np.ndarray) -> np.ndarray:
        return (h >> np.uint64(44)).astype(np.int64)

    def hashes(self, ids: np.ndarray, m: int) -> np.ndarray:
        n = len(ids) - self.spans[m] + 1
        if n <= 0:
            return np.zeros(0, np.uint64)
        own, total = ids.astype(np.uint64), np.zeros(n, np.uint64)
        for k in self.masks[m]:
            total += own[k : k + n] * self.weights[m, k]
        total ^= total >> np.uint64(31)
        total *= np.uint64(0x9E3779B97F4A7C15)
        return total

    def diagonals(self, ids: np.ndarray, most: int = 20_000) -> set[tuple[int, int]]:
        """(item, text position minus item position) of every meeting with enough equal tokens in a window around it."""
        found: set[tuple[int, int]] = set()
        gap = np.full(self.window, -2, np.int64)
        text = np.concatenate([gap, ids, gap])
        for m in range(len(self.masks)):
            h = self.hashes(ids, m)
            at = np.flatnonzero(self.table[self.slot(h)])
            low, high = np.searchsorted(self.hash, h[at], "left"), np.searchsorted(self.hash, h[at], "right")
            at, low, n = at[high > low], low[high > low], (high - low)[high > low]
            ends = np.cumsum(n)
            around = np.arange(self.spans[m] - self.window, self.window)
            for a in range(0, int(ends[-1]) if len(ends) else 0, most):
                every = np.arange(a, min(a + most, int(ends[-1])))
                own = np.searchsorted(ends, every, "right")
                hit = low[own] + every - (ends - n)[own]
                item, place, i = self.item[hit], self.place[hit], at[own]
                same = text[(i + self.window)[:, None] + around] == self.joined[(self.base[item] + place)[:, None] + around]
                total = np.concatenate([np.zeros((len(same), 1), np.int64), np.cumsum(same, axis=1)], axis=1)
                good = (total[:, self.window :] - total[:, : -self.window]).max(axis=1) >= self.least[item]
                found.update(zip(item[good].tolist(), (i - place)[good].tolist(), strict=True))
        return found


def overlap(text: np.ndarray, item: np.ndarray, shift: int, window: int, share: float):
    """Item positions in windows along one diagonal that agree in ``share`` of their tokens, and which agree."""
    a, b = max(0, -shift), min(len(item), len(text) - shift)
    width = min(window, len(item))
    if b - a < width:
        return None
    same = item[a:b] == text[a + shift : b + shift]
    total = np.concatenate([[0], np.cumsum(same)])
    good = np.flatnonzero(total[width:] - total[:-width] >= share * width)
    if not len(good):
        return None
    inside = np.zeros(b - a + 1, np.int64)
    np.add.at(inside, good, 1)
    np.add.at(inside, good + width, -1)
    inside = np.cumsum(inside)[:-1] > 0
    return a + np.flatnonzero(inside), same[inside]


def text_overlaps(index: SeedIndex, text: str | None, window: int, share: float):
    """For each item that a text overlaps: its number, tokens covered, tokens equal, first and last text token."""
    get = index.vocab.get
    ids = np.array([get(t, 0) for t in tokens(text)], np.int64)
    if not len(ids):
        return []
    by_item: dict[int, list] = {}
    for k, shift in index.diagonals(ids):
        got = overlap(ids, index.items[k], shift, window, share)
        if got is not None:
            by_item.setdefault(k, []).append((shift, *got))
    out = []
    for k, parts in sorted(by_item.items()):
        covered = {int(p) for _, at, _ in parts for p in at}
        equal = {int(p) for _, at, same in parts for p in at[same]}
        out.append((k, len(covered), len(equal), min(int(at[0]) + s for s, at, _ in parts), max(int(at[-1]) + s for s, at, _ in parts)))
    return out


def small_index(spark, benchmark: DataFrame, masks, most_chars: int, window: int, share: float):
    """A broadcast index of the test items if they have at most ``most_chars`` characters, else None."""
    size = benchmark.select(F.coalesce(F.sum(F.length("text")), F.lit(0)).alias("n")).first()["n"]
    if size > most_chars:
        return None
    items = [(r.item_id, r.text) for r in benchmark.select("item_id", "text").collect()]  # counted
    return spark.sparkContext.broadcast(SeedIndex(items, masks, window=window, share=share))


class Seeds:
    """Masked hashes of token hashes, for texts of any number, with the tokens around each place."""

    def __init__(self, lengths: list[int], masks, window: int, share: float, seed: int = 11, most: int = 120_000):
        uses: dict[str, set[int]] = {}
        for n in lengths:
            for m in masks if masks and n == window else covering_masks(n, least_equal(n, window, share)):
                uses.setdefault(m, set()).add(n)
        self.masks, self.spans, self.uses = [np.flatnonzero([c == "1" for c in m]) for m in uses], [len(m) for m in uses], list(uses.values())
        self.weights = np.random.default_rng(seed).integers(1, 2**63, (len(uses), max(self.spans, default=1)), np.uint64) | np.uint64(1)
        self.window, self.share, self.known, self.most = window, share, {}, most
        self.around = np.arange(1 - window, window)  # every window that holds a mask which begins here

    def _hash(self, word: str) -> int:
        if len(self.known) >= self.most:
            self.known.clear()
        got = self.known[word] = int.from_bytes(hashlib.blake2b(word.encode("utf-8", "surrogatepass"), digest_size=8).digest(), "little") | 2
        return got

    def ids(self, text: str | None) -> np.ndarray:
        found, get = tokens(text), self.known.get
        return np.fromiter(((get(w) or self._hash(w)) for w in found), np.uint64, len(found))

    def hashes(self, joined: np.ndarray, m: int) -> np.ndarray:
        total = np.zeros(max(0, len(joined) - self.spans[m] + 1), np.uint64)
        for k in self.masks[m]:
            total += joined[k : k + len(total)] * self.weights[m, k]
        total ^= total >> np.uint64(31)
        total *= np.uint64(0x9E3779B97F4A7C15)
        return total ^ (total >> np.uint64(29))

    def rows(self, texts: list[np.ndarray], gap: int, keep):
        """For each mask: its number, text numbers, places, hashes and the tokens around (bytes) of the hashes to keep."""
        own = np.full(self.window, gap, np.uint64)
        joined = np.concatenate([own, *(x for t in texts for x in (t, own))])
        sizes = np.array([len(t) + self.window for t in texts])
        base = self.window + np.cumsum(sizes) - sizes
        for m in range(len(self.masks)):
            h = self.hashes(joined, m)
            at = np.flatnonzero(keep(h, m))
            which = np.searchsorted(base, at, "right") - 1
            ok = (which >= 0) & (at - base[which] + self.spans[m] <= sizes[which] - self.window)
            at, which = at[ok], which[ok]
            yield m, which, at - base[which], h[at], fixed_bytes(joined[at[:, None] + self.around])


def fixed_bytes(rows: np.ndarray) -> pa.Array:
    rows = np.ascontiguousarray(rows)
    if not len(rows):
        return pa.array([], pa.binary())
    return pa.Array.from_buffers(pa.binary(rows.shape[1] * rows.itemsize), len(rows), [None, pa.py_buffer(rows.tobytes())]).cast(pa.binary())


ITEM_GAP, TEXT_GAP = 0, 1  # values that no token's hash has; they differ, so gaps are never equal
FILTER_BITS, MOST_FILTER_BITS = 32, 1 << 29
FACTORS = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9], np.uint64)


def slots(h: np.ndarray, bits: int) -> list[np.ndarray]:
    """Three places of each hash in a filter of a power of two of bits."""
    return [((h * c) >> np.uint64(65 - bits.bit_length())).astype(np.int64) for c in FACTORS]


def item_lengths(benchmark: DataFrame, window: int) -> list[int]:
    """Tokens of items, those of a whole window as one: a list that cannot be longer than the window."""

    def run(batches):
        for batch in sliced(batches):
            n = {min(len(tokens(t)), window) for t in batch.column(0).to_pylist()}
            yield pa.RecordBatch.from_arrays([pa.array(sorted(n), pa.int64())], names=["n"])

    return sorted(r.n for r in benchmark.select("text").mapInArrow(run, "n long").where("n > 0").distinct().collect())


def item_seeds(benchmark: DataFrame, seeds: Seeds) -> DataFrame:
    """hash, m (mask), item_id, ih (hash of the item's text), n (its tokens), place, item_around of every masked window."""

    def run(batches):
        for batch in sliced(batches):
            texts = [seeds.ids(t) for t in batch.column(2).to_pylist()]
            n = np.array([len(t) for t in texts], np.int64)
            for m, which, place, h, around in seeds.rows(texts, ITEM_GAP, lambda h, m: np.ones(len(h), bool)):
                ok = np.isin(np.minimum(n[which], seeds.window), list(seeds.uses[m]))
                rows = pa.array(which[ok])
                columns = [pa.array(h[ok].view(np.int64)), pa.array(np.full(len(rows), m), pa.int32()), batch.column(0).take(rows), batch.column(1).take(rows)]
                columns += [pa.array(n[which[ok]]), pa.array(place[ok]), around.filter(pa.array(ok))]
                yield pa.RecordBatch.from_arrays(columns, names=["hash", "m", "item_id", "ih", "n", "place", "item_around"])

    kind = benchmark.schema["item_id"].dataType.simpleString()
    return benchmark.select("item_id", F.xxhash64("text"), "text").mapInArrow(run, f"hash long, m int, item_id {kind}, ih long, n long, place long, item_around binary")


def seed_filter(windows: DataFrame, n: int):
    """A broadcast filter of the hashes, of ``FILTER_BITS`` bits for each and at most 64 MB; what it lets through is joined exactly."""
    bits = min(MOST_FILTER_BITS, max(1 << 12, 1 << (FILTER_BITS * n - 1).bit_length()))

    def run(batches):
        for batch in batches:
            at = np.concatenate(slots(batch.column(0).to_numpy(zero_copy_only=False).view(np.uint64), bits))
            yield pa.RecordBatch.from_arrays([pa.array(at >> 6), pa.array((np.uint64(1) << (at & 63).astype(np.uint64)).view(np.int64))], names=["word", "own"])

    found = windows.select("hash").mapInArrow(run, "word long, own long").groupBy("word").agg(F.bit_or("own").alias("own")).toArrow()
    table = np.zeros(bits >> 6, np.uint64)
    table[found.column("word").to_numpy()] = found.column("own").to_numpy().view(np.uint64)
    return windows.sparkSession.sparkContext.broadcast((bits, table))


def text_seeds(docs: DataFrame, key: str, text: str, seeds: Seeds, sent, most_tokens: int = 200_000) -> DataFrame:
    """hash, m, k, h (hash of the text), r (number of the row), pos, text_around of the masked windows that pass the filter."""

    def run(batches):
        bits, table = sent.value

        def keep(h, _):
            ok, at = np.zeros(len(h), bool), np.arange(len(h))
            for c in range(len(FACTORS)):  # few are left after the first place
                slot = slots(h[at], bits)[c]
                at = at[(table[slot >> 6] >> (slot & 63).astype(np.uint64)) & np.uint64(1) != 0]
            ok[at] = True
            return ok

        for batch in sliced(batches):
            texts, first, size = [], 0, 0
            every = batch.column(3).to_pylist()
            for i, t in enumerate(every):
                texts.append(seeds.ids(t))
                size += len(texts[-1])
                if size < most_tokens and i + 1 < len(every):
                    continue
                for m, which, place, h, around in seeds.rows(texts, TEXT_GAP, keep):
                    rows = pa.array(which + first)
                    columns = [pa.array(h.view(np.int64)), pa.array(np.full(len(rows), m), pa.int32()), *(batch.column(c).take(rows) for c in range(3)), pa.array(place), around]
                    yield pa.RecordBatch.from_arrays(columns, names=["hash", "m", "k", "h", "r", "pos", "text_around"])
                texts, first, size = [], i + 1, 0

    rows = docs.select(F.col(key).alias("k"), F.xxhash64(text).alias("h"), F.monotonically_increasing_id().alias("r"), F.col(text).alias("t"))
    return rows.mapInArrow(run, f"hash long, m int, k {docs.schema[key].dataType.simpleString()}, h long, r long, pos long, text_around binary")


def verified(met: DataFrame, seeds: Seeds) -> DataFrame:
    """The meetings inside a window that the rule accepts: covered and equal item tokens as bits of 64 token blocks."""
    names = ["k", "h", "r", "item_id", "ih", "n"]

    def run(batches):
        width, around = seeds.window, seeds.around
        for batch in batches:
            read = lambda c: np.frombuffer(b"".join(batch.column(c).to_pylist()), np.uint64).reshape(-1, len(around))  # noqa: E731, B023
            ours = read("text_around")
            same = ours == read("item_around")
            beyond = np.concatenate([np.zeros((len(same), 1), np.int64), np.cumsum(ours == TEXT_GAP, axis=1)], axis=1)
            n, m, place, pos = (batch.column(c).to_numpy(zero_copy_only=False).astype(np.int64) for c in ("n", "m", "place", "pos"))
            total = np.concatenate([np.zeros((len(same), 1), np.int64), np.cumsum(same, axis=1)], axis=1)
            own, need = np.minimum(n, width), np.array([least_equal(int(x), width, seeds.share) for x in n], np.int64)
            begin = np.arange(len(around))  # a window's first place; the mask begins at width - 1
            end = np.minimum(begin[None, :] + own[:, None], len(around))
            count = np.take_along_axis(total, end, axis=1) - total[:, :-1]
            spans = np.array(seeds.spans, np.int64)[m]
            good = (count >= need[:, None]) & (begin <= width - 1) & (begin[None, :] + own[:, None] >= (width - 1 + spans)[:, None])
            inside = (begin[None, :] + place[:, None] - (width - 1) >= 0) & (begin[None, :] + place[:, None] - (width - 1) + own[:, None] <= n[:, None])  # of the item
            good &= inside & (np.take_along_axis(beyond, end, axis=1) == beyond[:, :-1])  # and of the text
            hit = np.flatnonzero(good.any(axis=1))
            good, own, place, pos, same = good[hit], own[hit], place[hit], pos[hit], same[hit]
            a, b = good.argmax(axis=1), len(around) - 1 - good[:, ::-1].argmax(axis=1) + own
            covered = (begin >= a[:, None]) & (begin < b[:, None])
            at = place[:, None] + begin - (width - 1)
            for k in (0, 1):
                block = (place - (width - 1) + a >> 6) + k
                bit = np.where(covered & (at >> 6 == block[:, None]), np.uint64(1) << (at & 63).astype(np.uint64), np.uint64(0))
                ok = bit.any(axis=1)
                rows = pa.array(hit[ok])
                columns = [*(batch.column(c).take(rows) for c in names), pa.array(block[ok])]
                columns += [pa.array(np.bitwise_or.reduce(np.where(mask, bit, np.uint64(0))[ok], axis=1).view(np.int64)) for mask in (True, same)]
                columns += [pa.array((pos - (width - 1) + a)[ok]), pa.array((pos - (width - 1) + b - 1)[ok])]
                yield pa.RecordBatch.from_arrays(columns, names=[*names, "block", "covered", "equal", "first", "last"])

    kinds = ", ".join(f"{c} {met.schema[c].dataType.simpleString()}" for c in names)
    return met.mapInArrow(run, f"{kinds}, block long, covered long, equal long, first long, last long")


def joined_overlaps(docs: DataFrame, benchmark: DataFrame, key: str, text: str, window: int, share: float, masks) -> DataFrame:
    """The overlaps by a shuffled hash join, for test items of any size: k, h, r, item_id, ih, n, covered, equal, first, last.

    One pass over the texts. A filter of bounded size keeps the masked windows that may meet an item; these are joined to the
    items' windows on hash and mask, hot hashes being cut into parts, and each meeting is verified with the tokens around it.
    """
    seeds = Seeds(item_lengths(benchmark, window), masks, window, share)
    windows = saved(item_seeds(benchmark, seeds), "item-seeds")
    near = saved(text_seeds(docs, key, text, seeds, seed_filter(windows, max(1, windows.count()))), "text-seeds")
    hot = hot_keys(near.groupBy("hash", "m").agg(F.count("*").alias("n")), ["hash", "m"])
    bits = verified(split_join(near, windows, ["hash", "m"], hot), seeds).groupBy("k", "h", "r", "item_id", "ih", "n", "block").agg(
        F.bit_or("covered").alias("covered"), F.bit_or("equal").alias("equal"), F.min("first").alias("first"), F.max("last").alias("last")
    )
    return bits.groupBy("k", "h", "r", "item_id", "ih", "n").agg(
        F.sum(F.bit_count("covered")).alias("covered"), F.sum(F.bit_count("equal")).alias("equal"), F.min("first").alias("first"), F.max("last").alias("last")
    )


def find_overlaps(
    docs: DataFrame, benchmark: DataFrame, key: str = "doc_id", text: str = "text", window: int = 16, share: float = 0.75,
    masks=None, broadcast_chars: int = 16_000_000,
) -> DataFrame:
    """One row for each document and test item that overlap in ``window`` tokens (or a shorter whole item)
    of which at least ``share`` agree in place. ``masks`` replace those of items as long as the window.

    Returns key, item_id, item_tokens, matched_tokens (item tokens in such windows), similarity (share of them
    that are equal), first_token and last_token of the text.
    """
    sent = small_index(docs.sparkSession, benchmark, masks, broadcast_chars, window, share)
    if sent is None:
        found = joined_overlaps(docs, benchmark, key, text, window, share, masks)
        return found.select(
            F.col("k").alias(key), "item_id", F.col("n").alias("item_tokens"), F.col("covered").alias("matched_tokens"), (F.col("equal") / F.col("covered")).alias("similarity"),
            F.col("first").alias("first_token"), F.col("last").alias("last_token"),
        )

    def run(batches):
        index = sent.value
        for batch in sliced(batches):
            at, rows = [], []
            for i, t in enumerate(batch.column(1).to_pylist()):
                for k, covered, equal, first, last in text_overlaps(index, t, window, share):
                    at.append(i)
                    rows.append((index.ids[k], len(index.items[k]), covered, equal / covered, first, last))
            kinds = [pa.int64()] * 3 + [pa.float64()] + [pa.int64()] * 2
            columns = list(zip(*rows, strict=True)) or [[] for _ in kinds]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0).take(pa.array(at, pa.int64())), *(pa.array(list(c), k) for c, k in zip(columns, kinds, strict=True))],
                names=[key, "item_id", "item_tokens", "matched_tokens", "similarity", "first_token", "last_token"],
            )

    return docs.select(key, F.col(text)).mapInArrow(run, f"{key} {docs.schema[key].dataType.simpleString()}, {SCHEMA}")


def without_overlaps(docs: DataFrame, benchmark: DataFrame, key: str = "doc_id", text: str = "text", window: int = 16, share: float = 0.75, masks=None, broadcast_chars: int = 16_000_000) -> DataFrame:
    """The rows that overlap no test item, by the same rule: a filter in the pass itself, or beyond the broadcast an anti-join."""
    names = docs.columns
    sent = small_index(docs.sparkSession, benchmark, masks, broadcast_chars, window, share)
    if sent is None:
        k, h = unused(docs, "k", "h")
        gone = joined_overlaps(docs, benchmark, key, text, window, share, masks).select(F.col("k").alias(k), F.col("h").alias(h)).distinct()
        return docs.join(gone, F.col(key).eqNullSafe(F.col(k)) & (F.xxhash64(text) == F.col(h)), "left_anti")

    def run(batches):
        index = sent.value
        for batch in sliced(batches):
            clean = [not text_overlaps(index, t, window, share) for t in batch.column(0).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(1 + i) for i in range(len(names))], names=names).filter(pa.array(clean, pa.bool_()))

    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema)
    return docs.select(F.col(text).alias(unused(docs, "_text")[0]), *names).mapInArrow(run, kinds)


def op5_benchmark_decontamination(spark, sf_dir: str) -> DataFrame:
    return find_overlaps(read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "benchmark"))


QUERIES = {"op5_benchmark_decontamination": op5_benchmark_decontamination}
ORACLES: dict[str, str] = {}
