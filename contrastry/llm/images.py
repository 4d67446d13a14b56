"""Local image descriptors that find cropped or edited copies.

Corners are found at several scales (Harris response, local maxima), each gets an orientation from
its patch's intensity centroid, and a descriptor of 256 comparisons of smoothed pixels along a pattern
turned by that orientation. Descriptors are cut into eight 32-bit keys: two that differ in at most
seven bits share a key (Hamming tables). Descriptors that share a key and are close enough are a pair
of corners; its orientations and scales, with its places, propose a rotation, a scale ratio and a
shift from the image to the query. Each proposal is fitted by least squares to the pairs near it, of
all scales together, and so many corners as then agree within the tolerance are its votes; enough
votes are a match. The area of agreement lies around the fit, so there are no cell edges.

Equal images are one class, and what is described, joined and returned are classes: a group of exact
copies with a third of all rows is one image. A search reads all images once, however many queries there
are. Tables of a bounded number of query corners are handed to every task. It has all corners of its images and of all
queries, so it also votes, and only matches leave it; what cannot reach the votes (too few corners, or turns that are too
far apart) is told before the fits. More query corners are joined with the tables of all images on (table, key), both
shuffled, so that neither side is held anywhere. Before such a join, a bit map of fixed size that all query keys are
hashed into tells which rows of the images can have a partner; the others are never written. A pair of corners that
shares several keys counts once. There, the pairs of one query and one image meet as one row of arrays and are voted on
together, whatever the files and batches were.

Defined results: a null or empty image has no corners and no match; images smaller than the patch
have none either; identical images match; of equal votes the first proposal in the order of corners
counts; rows without an id are not searched; repeated ids with one image are one row of their class, with
several images the id is in several classes; empty tables give no rows; only the id and image columns are read.
"""

from __future__ import annotations

import zlib
from collections.abc import Callable, Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import materialise, ship, small_batches, table
from .graph import components
from .hashing import mix64

TESTS, TURNS, REACH, TABLES = 256, 64, 9, 8
SCALES = (1, 2)
#: Steps of a third of an octave for queries: with SCALES, a copy of 0.4 to 2 times the size has a pair of scales that fits.
QUERY_SCALES = (0.8, 1, 1.25, 1.6, 2)
#: One row for each image that has corners: whatever cuts rows into batches or files keeps an image whole.
CORNERS = "image_id long, scale array<float>, y array<float>, x array<float>, angle array<float>, descriptors binary"
MATCHES = "query_id long, image_id long, votes int, rotation double, ratio double, shift_y double, shift_x double"


def _pattern() -> tuple[np.ndarray, np.ndarray]:
    """Offsets (turn, test, 2 ends) of the comparisons, rows and columns."""
    points = np.clip(np.random.default_rng(11).normal(0, REACH / 2.2, (TESTS, 2, 2)), -REACH * 0.7, REACH * 0.7)
    angle = np.arange(TURNS) * 2 * np.pi / TURNS
    y = points[..., 0] * np.cos(angle)[:, None, None] + points[..., 1] * np.sin(angle)[:, None, None]
    x = -points[..., 0] * np.sin(angle)[:, None, None] + points[..., 1] * np.cos(angle)[:, None, None]
    return np.rint(y).astype(int), np.rint(x).astype(int)


def _box(a: np.ndarray, r: int) -> np.ndarray:
    """Mean over a square of 2 r + 1 pixels of each image of a stack, edges repeated."""
    for axis in (1, 2):
        n = a.shape[axis]
        padded = np.pad(a, [(r, r) if k == axis else (0, 0) for k in range(3)], mode="edge")
        a = sum((padded[:, i : i + n] if axis == 1 else padded[:, :, i : i + n] for i in range(1, 2 * r + 1)), padded[:, :n] if axis == 1 else padded[:, :, :n])
    return a / np.float32((2 * r + 1) ** 2)


_ROWS, _COLUMNS = _pattern()


def _shrunk(stack: np.ndarray, scale: float) -> np.ndarray:
    """The images at 1 / scale of their size: means of squares for whole scales, else by linear interpolation."""
    n, h, w = len(stack), int(stack.shape[1] / scale), int(stack.shape[2] / scale)
    if scale == int(scale):
        k = int(scale)
        return stack[:, : h * k, : w * k].astype(np.float32).reshape(n, h, k, w, k).mean(axis=(2, 4))
    a = stack.astype(np.float32)
    for axis, size in ((1, h), (2, w)):
        at = np.clip((np.arange(size) + 0.5) * scale - 0.5, 0, a.shape[axis] - 1)
        low = np.minimum(at.astype(int), max(a.shape[axis] - 2, 0))
        part = (at - low).astype(np.float32).reshape((1, -1, 1) if axis == 1 else (1, 1, -1))
        a = np.take(a, low, axis) * (1 - part) + np.take(a, np.minimum(low + 1, a.shape[axis] - 1), axis) * part
    return a


def stack_corners(stack: np.ndarray, scales: tuple[float, ...] = SCALES, quality: float = 0.02, at_once: int = 2000) -> tuple[np.ndarray, ...]:
    """Of the corners of grey images of one size, in the order of images: image, scale, row, column (in pixels of the full image), orientation and descriptor."""
    found = []
    for scale in scales:
        h, w = int(stack.shape[1] / scale), int(stack.shape[2] / scale)
        if min(h, w) <= 2 * REACH + 2:
            continue
        smooth = _box(_shrunk(stack, scale), 1)
        gy, gx = np.gradient(smooth, axis=(1, 2))
        yy, xx, xy = _box(gy * gy, 2), _box(gx * gx, 2), _box(gx * gy, 2)
        response = yy * xx - xy * xy - np.float32(0.05) * (yy + xx) ** 2
        inner = response[:, REACH:-REACH, REACH:-REACH]
        high = inner > quality * np.maximum(response.max(axis=(1, 2)), 1e-9)[:, None, None]
        for dy in (-1, 0, 1):
            for dx in (-1, 0, 1):
                if dy or dx:
                    high &= inner > response[:, REACH + dy : h - REACH + dy, REACH + dx : w - REACH + dx]
        of, ys, xs = np.nonzero(high)
        ys, xs = ys + REACH, xs + REACH
        reach = np.arange(-REACH, REACH + 1)
        disc = (reach[:, None] ** 2 + reach**2 <= REACH**2).astype(np.float32)
        for a in range(0, len(of), at_once):
            i, y, x = of[a : a + at_once], ys[a : a + at_once], xs[a : a + at_once]
            patch = smooth[i[:, None, None], y[:, None, None] + reach[:, None], x[:, None, None] + reach]
            patch = (patch - patch.mean(axis=(1, 2), keepdims=True)) * disc
            angle = np.arctan2(patch.sum(axis=2) @ reach, patch.sum(axis=1) @ reach)
            turn = np.rint(angle / (2 * np.pi) * TURNS).astype(int) % TURNS
            row, column = np.clip(y[:, None, None] + _ROWS[turn], 0, h - 1), np.clip(x[:, None, None] + _COLUMNS[turn], 0, w - 1)
            values = smooth[i[:, None, None], row, column]
            found.append((i, np.full(len(i), scale, np.float32), (y + 0.5) * scale - 0.5, (x + 0.5) * scale - 0.5, angle, np.packbits(values[..., 0] < values[..., 1], axis=1)))
    if not found:
        return (np.zeros(0, np.int64), *[np.zeros(0, np.float32)] * 4, np.zeros((0, TESTS // 8), np.uint8))
    parts = [np.concatenate(x) for x in zip(*found)]
    order = np.argsort(parts[0], kind="stable")
    return tuple(x[order] for x in parts)


def corners(image: np.ndarray, scales: tuple[float, ...] = SCALES, quality: float = 0.02) -> list[tuple[float, float, float, float, bytes]]:
    """scale, row, column (in pixels of the full image), orientation and descriptor of the corners of a grey image."""
    _, *places, bits = stack_corners(image[None], scales, quality)
    return [(*map(float, p), b.tobytes()) for *p, b in zip(*places, bits)]


def _describe(decode: Callable[[object], np.ndarray | None], scales: tuple[float, ...]):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for a in range(0, len(batch), 100):
                by_size: dict[tuple, list] = {}
                for image_id, raw in zip(batch["image_id"].iloc[a : a + 100], batch["image"].iloc[a : a + 100]):
                    image = decode(raw) if raw is not None and not pd.isna(image_id) else None
                    if image is not None and image.size:
                        by_size.setdefault(image.shape, []).append((int(image_id), image))
                rows = []
                for held in by_size.values():
                    of, *places, bits = stack_corners(np.stack([x[1] for x in held]), scales)
                    cuts = np.searchsorted(of, np.arange(len(held) + 1))
                    for (image_id, _), lo, hi in zip(held, cuts[:-1].tolist(), cuts[1:].tolist()):
                        if hi > lo:
                            rows.append((image_id, *[p[lo:hi].astype(np.float32) for p in places], bits[lo:hi].tobytes()))
                yield pd.DataFrame(rows, columns=["image_id", "scale", "y", "x", "angle", "descriptors"])

    return run


def describe(images: DataFrame, decode: Callable[[object], np.ndarray | None], scales: tuple[float, ...] = SCALES) -> DataFrame:
    """A row with all corners and descriptors for each image of (image_id, image) that has any; decode makes a grey array of an image value."""
    ship(images.sparkSession)
    return images.select(F.col("image_id").cast("long").alias("image_id"), "image").mapInPandas(_describe(decode, scales), CORNERS)


def classes(images: DataFrame) -> DataFrame:
    """image_id and class_id of every row: the smallest id of the rows with an equal image (by 128 bits of hashes of its value); null without an id."""
    rows = images.select(F.col("image_id").cast("long").alias("image_id"), F.xxhash64("image").alias("h"), F.xxhash64(F.lit(1), "image").alias("g"))
    firsts = rows.groupBy("h", "g").agg(F.min("image_id").alias("class_id"))
    return rows.join(firsts, ["h", "g"]).select("image_id", F.when(F.col("image_id").isNotNull(), F.col("class_id")).alias("class_id"))


# --- Hamming tables ------------------------------------------------------------------------------

ROWS = "key long, image_id long, corner int, scale float, y float, x float, angle float, w0 long, w1 long, w2 long, w3 long"
PAIRS = ", ".join(f"image_id_{s} long, corner_{s} int, scale_{s} float, y_{s} float, x_{s} float, angle_{s} float" for s in "qi")
MAP_BITS, MAP_BLOCK = 26, 1 << 17
#: Up to so many corners of queries (some 40 MB of tables) are broadcast.
BROADCAST_CORNERS = 250_000


def table_keys(bits: np.ndarray) -> np.ndarray:
    """The keys (a column for each table) of descriptors, table number in the high half."""
    keys = np.ascontiguousarray(bits).view("<u4").astype(np.int64)
    return keys | (np.arange(TABLES, dtype=np.int64) << 32)


def _place(keys: np.ndarray) -> np.ndarray:
    return (mix64(keys.astype(np.uint64)) >> np.uint64(64 - MAP_BITS)).astype(np.int64)


def _mark(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    seen = np.zeros(1 << MAP_BITS >> 3, np.uint8)
    for batch in batches:
        for raw in batch["descriptors"]:
            at = _place(table_keys(np.frombuffer(raw, np.uint8).reshape(-1, TESTS // 8)).ravel())
            np.bitwise_or.at(seen, at >> 3, (1 << (at & 7)).astype(np.uint8))
    for k in range(0, len(seen), MAP_BLOCK):
        part = seen[k : k + MAP_BLOCK]
        if part.any():
            yield pd.DataFrame({"block": [k // MAP_BLOCK], "bits": [zlib.compress(part.tobytes(), 1)]})


def _unite(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    total: dict[int, np.ndarray] = {}
    for batch in batches:
        for block, raw in zip(batch["block"], batch["bits"]):
            bits = np.frombuffer(zlib.decompress(raw), np.uint8)
            total[block] = total[block] | bits if block in total else bits
    for block, bits in total.items():
        yield pd.DataFrame({"block": [block], "bits": [zlib.compress(bits.tobytes(), 1)]})


def key_map(queries: DataFrame) -> np.ndarray:
    """A bit map of fixed size with the places of all query keys."""
    parts = queries.select("descriptors").mapInPandas(_mark, "block int, bits binary").repartition("block").mapInPandas(_unite, "block int, bits binary")
    out = np.zeros(1 << MAP_BITS >> 3, np.uint8)
    for r in parts.collect():
        out[r.block * MAP_BLOCK : (r.block + 1) * MAP_BLOCK] = np.frombuffer(zlib.decompress(r.bits), np.uint8)
    return out


def _keyed(there):
    """Rows of the Hamming tables, a row for each key of a corner; there: a broadcast bit map of the keys that can have a partner, or None."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        known = there.value if there is not None else None
        for batch in batches:
            for a, b in _stretches(batch["y"].map(len).to_numpy("int64")):
                part = batch.iloc[a:b]
                sizes = part["y"].map(len).to_numpy("int64")
                bits = np.frombuffer(b"".join(part["descriptors"]), np.uint8).reshape(-1, TESTS // 8)
                keys = table_keys(bits)
                if known is None:
                    row, t = (x.ravel() for x in np.indices(keys.shape))
                else:
                    at = _place(keys)
                    row, t = np.nonzero(known[at >> 3] >> (at & 7) & 1)
                words = np.ascontiguousarray(bits).view("<i8")
                number = np.arange(len(bits)) - np.repeat(np.cumsum(sizes) - sizes, sizes)
                place = {c: np.concatenate(part[c].to_list())[row] for c in ("scale", "y", "x", "angle")}
                yield pd.DataFrame({"key": keys[row, t], "image_id": np.repeat(part["image_id"].to_numpy("int64"), sizes)[row], "corner": number[row].astype("int32"), **place, **{f"w{i}": words[row, i] for i in range(4)}})

    return run


class HammingTables:
    """Eight sorted key tables over the descriptors of a bounded number of query corners; rows as in CORNERS."""

    def __init__(self, rows: list):
        sizes = [len(r.y) for r in rows]
        self.ids = np.repeat(np.array([r.image_id for r in rows], dtype=np.int64), sizes)
        self.of = np.repeat(np.arange(len(rows)), sizes)
        self.corner = np.concatenate([np.arange(n, dtype=np.int32) for n in sizes]) if rows else np.zeros(0, np.int32)
        self.place = {c: np.array([v for r in rows for v in r[c]], dtype=np.float32) for c in ("scale", "y", "x", "angle")}
        self.bits = np.frombuffer(b"".join(bytes(r.descriptors) for r in rows), dtype=np.uint8).reshape(-1, TESTS // 8)
        keys, self.words = np.ascontiguousarray(self.bits).view("<u4"), np.ascontiguousarray(self.bits).view("<u8")
        self.order = [np.argsort(keys[:, t], kind="stable") for t in range(TABLES)]
        self.keys = [keys[o, t] for t, o in enumerate(self.order)]

    def near(self, bits: np.ndarray, most: int, step: int = 500_000) -> tuple[np.ndarray, np.ndarray]:
        """Pairs (row of bits, row of the tables) that share a key and differ in at most so many bits, once each; rows go in steps of about so many key hits."""
        keys = np.ascontiguousarray(bits).view("<u4")
        hits = sum((np.searchsorted(k, keys[:, t], "right") - np.searchsorted(k, keys[:, t], "left") for t, k in enumerate(self.keys)), np.zeros(len(bits), np.int64))
        cuts = [0, *(np.flatnonzero(np.diff(np.cumsum(hits) // step)) + 1).tolist(), len(bits)]
        parts = [self._near(bits[a:b], keys[a:b], most, a) for a, b in zip(cuts, cuts[1:]) if b > a]
        return tuple(np.concatenate(x) for x in zip(*parts)) if parts else (np.zeros(0, np.int64), np.zeros(0, np.int64))

    def _near(self, bits: np.ndarray, keys: np.ndarray, most: int, first: int) -> tuple[np.ndarray, np.ndarray]:
        words, found = np.ascontiguousarray(bits).view("<u8"), []
        for t in range(TABLES):
            low, high = np.searchsorted(self.keys[t], keys[:, t], "left"), np.searchsorted(self.keys[t], keys[:, t], "right")
            n = high - low
            mine = np.repeat(np.arange(len(bits)), n)
            other = self.order[t][np.arange(len(mine)) - np.repeat(np.cumsum(n) - n, n) + np.repeat(low, n)]
            # Word by word, that with the shared key last: most pairs are too far apart in the first one or two.
            apart = np.zeros(len(mine), np.int64)
            for w in ((t // 2 + k) % words.shape[1] for k in range(1, words.shape[1] + 1)):
                apart += np.bitwise_count(words[mine, w] ^ self.words[other, w])
                close = apart <= most
                mine, other, apart = mine[close], other[close], apart[close]
            found.append(mine * max(1, len(self.bits)) + other)
        both = np.unique(np.concatenate(found))
        return both // max(1, len(self.bits)) + first, both % max(1, len(self.bits))


def _held_pairs(t: HammingTables, batch: pd.DataFrame, most_bits: int, least: int) -> Iterator[tuple]:
    """For stretches of the rows of CORNERS: image and number (in it) of each corner, its place, and the pairs (corner, row of the tables) of each query and image that have at least so many, in the order of query and image, with the number of that group."""
    for a, b in _stretches(batch["y"].map(len).to_numpy("int64")):
        part = batch.iloc[a:b]
        sizes = part["y"].map(len).to_numpy("int64")
        image = np.repeat(np.arange(len(part)), sizes)
        number = np.arange(len(image)) - np.repeat(np.cumsum(sizes) - sizes, sizes)
        mine, other = t.near(np.frombuffer(b"".join(part["descriptors"]), np.uint8).reshape(-1, TESTS // 8), most_bits)
        _, group, n = np.unique(image[mine] * (len(t.bits) + 1) + t.of[other], return_inverse=True, return_counts=True)
        keep = np.flatnonzero(n[group] >= least)
        keep = keep[np.argsort(group[keep], kind="stable")]
        place = {c: np.concatenate(part[c].to_list()) for c in t.place}
        yield part["image_id"].to_numpy("int64")[image], number.astype("int32"), place, mine[keep], other[keep], group[keep]


def _near(tables, most_bits: int, least: int):
    """Pairs of corners found in broadcast tables, of images that have at least so many with a query."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        t = tables.value
        for batch in batches:
            for image_id, number, place, mine, other, _ in _held_pairs(t, batch, most_bits, least):
                asked = {"image_id_q": t.ids[other], "corner_q": t.corner[other], **{f"{c}_q": x[other] for c, x in t.place.items()}}
                held = {"image_id_i": image_id[mine], "corner_i": number[mine], **{f"{c}_i": x[mine] for c, x in place.items()}}
                yield pd.DataFrame(asked | held)

    return run


def _broadcast_tables(queries: DataFrame):
    """Broadcast tables of the corners of all queries; None if there are more than BROADCAST_CORNERS."""
    if (queries.agg(F.sum(F.size("y"))).first()[0] or 0) > BROADCAST_CORNERS:
        return None
    return queries.sparkSession.sparkContext.broadcast(HammingTables(queries.orderBy("image_id").collect()))


def corner_pairs(queries: DataFrame, everything: DataFrame, most_bits: int, least: int = 1) -> DataFrame:
    """image_id_q, image_id_i and both corners of every pair of descriptors that share a key and differ in at most so many bits, each once.

    Images with fewer than least such pairs with a query may be left out. Up to BROADCAST_CORNERS query corners are handed to
    every task, which looks its images up; more are joined by a shuffle of both sides' keys.
    """
    spark = everything.sparkSession
    ship(spark)
    if tables := _broadcast_tables(queries):
        with small_batches(spark, 500):
            return materialise(everything.mapInPandas(_near(tables, most_bits, least), PAIRS), "image-pairs")
    there = spark.sparkContext.broadcast(key_map(queries))
    renamed = lambda df, s: df.select("key", *[F.col(c).alias(f"{c}_{s}") for c in df.columns if c != "key"])
    with small_batches(spark, 500):
        asked = renamed(materialise(queries.mapInPandas(_keyed(None), ROWS), "image-query-keys"), "q")
        held = renamed(materialise(everything.mapInPandas(_keyed(there), ROWS), "image-keys"), "i")
    there.unpersist()
    apart = [F.col(f"w{i}_q").bitwiseXOR(F.col(f"w{i}_i")) for i in range(4)]
    # The first table whose key is shared: the pair counts there and nowhere else.
    low = F.lit((1 << 32) - 1).cast("long")
    first = F.coalesce(*[F.when((x if half == 0 else F.shiftrightunsigned(x, 32)).bitwiseAND(low) == 0, F.lit(2 * i + half)) for i, x in enumerate(apart) for half in (0, 1)])
    bits = sum((F.bit_count(x) for x in apart[1:]), F.bit_count(apart[0]))
    return asked.join(held, "key").filter((bits <= most_bits) & (first == F.shiftright("key", 32)))


#: A pair's own rotation may differ from that of the transform it votes for by so much.
MOST_TURN = 0.5


def _between(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Angles between two directions, 0 to pi."""
    return np.abs((a - b + np.pi) % (2 * np.pi) - np.pi)


def _distinct(inside: np.ndarray, which: np.ndarray) -> np.ndarray:
    """For each row of inside, how many different values of which it marks."""
    order = np.argsort(which, kind="stable")
    starts = np.flatnonzero(np.diff(which[order], prepend=-1))
    return np.logical_or.reduceat(inside[:, order], starts, axis=1).sum(axis=1)


def similarity(query: np.ndarray, image: np.ndarray, of_query: np.ndarray, of_image: np.ndarray, min_votes: int, tolerance: float, step: int = 32) -> tuple | None:
    """votes, rotation, ratio and shift (y, x) of the similarity transform that most pairs of corners agree on, or None.

    query and image hold scale, y, x and orientation for each pair, of_query and of_image the numbers of their corners. A corner votes once.
    """
    to, at = query[:, 2] + 1j * query[:, 1], image[:, 2] + 1j * image[:, 1]
    turn, ratio = query[:, 3] - image[:, 3], query[:, 0] / image[:, 0]
    radius = tolerance / 2 * np.maximum(1, query[:, 0])
    best, open_ = None, np.ones(len(to), dtype=bool)
    while open_.any():
        base = np.flatnonzero(open_)[:step]
        open_[base] = False
        a = ratio[base] * np.exp(1j * turn[base])
        b = to[base] - a * at[base]
        # What a single pair proposes is rough: far pairs may deviate more, until fits have made it exact.
        for times, slope in ((2, 0.3), (2, 0.1), (1.5, 0), (1, 0), (1, 0)):
            near = radius * times + slope * np.abs(to - to[base][:, None])
            inside = np.abs(to - a[:, None] * at - b[:, None]) <= near
            inside &= (_between(np.angle(a)[:, None], turn) <= MOST_TURN) & (np.abs(np.log(np.maximum(np.abs(a), 1e-9)[:, None] / ratio)) <= 0.45)
            n = inside.sum(axis=1)
            keep = n >= min_votes
            if not keep.any():
                break
            base, inside, n = base[keep], inside[keep], n[keep]
            w = inside.astype(float)
            mean_at, mean_to = w @ at / n, w @ to / n
            spread = w @ np.abs(at) ** 2 / n - np.abs(mean_at) ** 2
            a = (w @ (to * at.conj()) / n - mean_to * mean_at.conj()) / np.maximum(spread, 1e-9)
            b = mean_to - a * mean_at
        if not keep.any():
            continue
        # inside belongs to the fit before the last: it is what has been counted.
        votes = np.minimum(_distinct(inside, of_query), _distinct(inside, of_image))
        k = int(votes.argmax())
        if votes[k] >= min_votes and (best is None or votes[k] > best[0]):
            best = (int(votes[k]), float(np.angle(a[k])), float(np.abs(a[k])), float(b[k].imag), float(b[k].real))
            # A larger agreement has a pair outside this one, which proposes it.
            open_ &= ~inside[k]
    return best


def _stretches(sizes: np.ndarray, most: int = 2000) -> Iterator[tuple[int, int]]:
    """Ranges of rows with about so many corners together; a larger image is a range of its own."""
    first, held = 0, 0
    for i, n in enumerate(sizes.tolist()):
        if held and held + n > most:
            yield first, i
            first, held = i, 0
        held += n
    if held:
        yield first, len(sizes)


PAIR = ["corner_q", "corner_i", *[f"{c}_{s}" for s in "qi" for c in ("scale", "y", "x", "angle")]]


def _vote(min_votes: int, tolerance: int):
    """Rows (query_id, image_id, arrays of the columns of PAIR) to those with enough votes."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            out = []
            for r in batch.itertuples(index=False):
                order = np.lexsort((r.corner_i, r.corner_q))
                side = lambda s: np.column_stack([np.asarray(getattr(r, f"{c}_{s}"), float) for c in ("scale", "y", "x", "angle")])[order]  # noqa: B023, E731
                if found := similarity(side("q"), side("i"), r.corner_q[order], r.corner_i[order], min_votes, tolerance):
                    out.append((r.query_id, r.image_id, *found))
            yield pd.DataFrame(out, columns=["query_id", "image_id", "votes", "rotation", "ratio", "shift_y", "shift_x"])

    return run


def _may_agree(group: np.ndarray, of_query: np.ndarray, of_image: np.ndarray, turn: np.ndarray, least: int) -> np.ndarray:
    """Of groups of pairs (numbers from 0), which can have so many votes: so many corners on both sides, and so many pairs with turns within the arc that one transform allows."""
    n = int(group.max(initial=-1)) + 1
    good = np.zeros(n, dtype=bool)
    order = np.lexsort((turns := np.concatenate([turn % (2 * np.pi), turn % (2 * np.pi) + 2 * np.pi]), groups := np.concatenate([group, group])))
    first, last = order[: max(0, len(order) - least + 1)], order[least - 1 :]
    good[groups[first[(groups[first] == groups[last]) & (turns[last] - turns[first] <= 2 * MOST_TURN + 1e-6)]]] = True
    for corner in (of_query, of_image):
        good &= np.bincount(np.unique(group.astype(np.int64) << 32 | corner) >> 32, minlength=n) >= least
    return good


def _search(tables, most_bits: int, min_votes: int, tolerance: int):
    """Matches of images (rows of CORNERS) with the queries of broadcast tables; a task has all corners of both, so it votes and no pair of corners leaves it."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        t = tables.value
        for batch in batches:
            out = []
            for image_id, number, place, mine, other, group in _held_pairs(t, batch, most_bits, min_votes):
                group = np.unique(group, return_inverse=True)[1]
                keep = _may_agree(group, t.corner[other], number[mine], t.place["angle"][other].astype(float) - place["angle"][mine], min_votes)[group]
                mine, other, group = mine[keep], other[keep], group[keep]
                cuts = np.flatnonzero(np.diff(group, prepend=-1, append=-1)) if len(group) else []
                for a, b in zip(cuts[:-1], cuts[1:]):
                    order = np.lexsort((number[mine[a:b]], t.corner[other[a:b]]))
                    m, o = mine[a:b][order], other[a:b][order]
                    side = lambda held, at: np.column_stack([held[c][at].astype(float) for c in ("scale", "y", "x", "angle")])
                    if found := similarity(side(t.place, o), side(place, m), t.corner[o], number[m], min_votes, tolerance):
                        out.append((t.ids[o[0]], image_id[m[0]], *found))
            yield pd.DataFrame(out, columns=["query_id", "image_id", "votes", "rotation", "ratio", "shift_y", "shift_x"])

    return run


def search(queries: DataFrame, everything: DataFrame, most_bits: int = 24, min_votes: int = 8, tolerance: int = 4) -> DataFrame:
    """Matches of query images among all images, both as rows of corners (describe); of rows that repeat an id each is judged alone and the best counts."""
    spark = everything.sparkSession
    number = lambda df: df.withColumn("row", F.monotonically_increasing_id())
    queries, everything = (materialise(number(x), "image-rows") for x in (queries, everything))
    ids = lambda df, name: df.select(F.col("row").alias(f"{name}_row"), F.col("image_id").alias(f"{name}_id"))
    as_rows = lambda df: df.withColumn("image_id", F.col("row")).drop("row")
    asked, held = as_rows(queries), as_rows(everything)
    ship(spark)
    if tables := _broadcast_tables(asked):
        with small_batches(spark, 500):
            found = materialise(held.mapInPandas(_search(tables, most_bits, min_votes, tolerance), MATCHES), "image-matches")
        tables.unpersist()
    else:
        both = corner_pairs(asked, held, most_bits, min_votes).groupBy(F.col("image_id_q").alias("query_id"), F.col("image_id_i").alias("image_id"))
        both = both.agg(F.collect_list(F.struct(*PAIR)).alias("pairs")).filter(F.size("pairs") >= min_votes)
        with small_batches(spark, 200):
            found = materialise(both.select("query_id", "image_id", *[F.col(f"pairs.{c}").alias(c) for c in PAIR]).mapInPandas(_vote(min_votes, tolerance), MATCHES), "image-matches")
    found = found.withColumnsRenamed({"query_id": "query_row", "image_id": "image_row"}).join(ids(queries, "query"), "query_row").join(ids(everything, "image"), "image_row")
    best = found.groupBy("query_id", "image_id").agg(F.max(F.struct("votes", "rotation", "ratio", "shift_y", "shift_x")).alias("b"))
    return best.select("query_id", "image_id", "b.*")


@lru_cache(maxsize=1)
def _waves(n: int = 64, side: int = 96) -> np.ndarray:
    """Plane waves with wavelengths of 7 to 24 pixels in all directions."""
    r = np.random.default_rng(23)
    angle, phase, pixels = r.uniform(0, np.pi, n), r.uniform(0, 2 * np.pi, n), np.arange(side)
    k = 2 * np.pi / r.uniform(7, 24, n)
    across = np.cos(angle)[:, None, None] * pixels[:, None] + np.sin(angle)[:, None, None] * pixels
    return np.cos(k[:, None, None] * across + phase[:, None, None]).astype(np.float32)


def wave_image(vector) -> np.ndarray | None:
    """An embedding of 64 numbers as a grey image: its numbers are the heights of 64 fixed plane waves."""
    if vector is None or not len(vector):
        return None
    if len(vector) != len(_waves()):
        raise ValueError(f"wave images are made of {len(_waves())} numbers, not {len(vector)}")
    v = np.nan_to_num(np.asarray(vector, dtype=np.float32), nan=0.0, posinf=0.0, neginf=0.0)
    field = np.tensordot(v, _waves(), axes=1)
    return np.clip(128 + 45 * field / max(float(field.std()), 1e-9), 0, 255).astype(np.uint8)


def edited_copy(image: np.ndarray | None) -> np.ndarray | None:
    """A cropped, paler copy with an overpainted patch: what a search has to find again."""
    if image is None:
        return None
    out = np.clip(image[5:-7, 8:-3].astype(float) * 0.85 + 20, 0, 255).astype(np.uint8)
    out[10:22, 12:26] = 255
    return out


def _wave_copy(vector) -> np.ndarray | None:
    return edited_copy(wave_image(vector))


def by_image(members: DataFrame, asked: DataFrame, matches: DataFrame) -> DataFrame:
    """Every row of members (classes) once: image_id, class_id, group_id (smallest class that matches lead to), and of its class n_queries (query ids that match), n_query_classes, best_query and votes.

    asked: class_id of each query id; matches: between classes. A group of copies is its representative with this membership; its pairs are not listed.
    """
    times = asked.groupBy("class_id").agg(F.count(F.lit(1)).alias("times"))
    counted = matches.join(times, F.col("query_id") == F.col("class_id")).groupBy(F.col("image_id").alias("of_class"))
    found = counted.agg(F.sum("times").alias("n_queries"), F.count(F.lit(1)).alias("n_query_classes"), F.max(F.struct("votes", -F.col("query_id"))).alias("best"))
    links = matches.filter("query_id != image_id").select(F.least("query_id", "image_id").alias("a"), F.greatest("query_id", "image_id").alias("b")).distinct()
    groups = components(links).select(F.col("node").alias("in_class"), F.col("label").alias("group_id"))
    joined = members.join(found, F.col("class_id") == F.col("of_class"), "left").join(groups, F.col("class_id") == F.col("in_class"), "left")
    none = F.lit(0).cast("long")
    return joined.select("image_id", "class_id", F.coalesce("group_id", "class_id").alias("group_id"), F.coalesce("n_queries", none).alias("n_queries"), F.coalesce("n_query_classes", none).alias("n_query_classes"), (-F.col("best.col2")).alias("best_query"), F.col("best.votes").alias("votes"))


def copies_of(images: DataFrame, is_query, decode, decode_query) -> tuple[DataFrame, DataFrame, DataFrame]:
    """members (image_id, class_id), asked (class_id of each query id) and matches between classes, of images (image_id, image); decode_query makes the query's picture."""
    members = materialise(classes(images), "image-classes")
    first = members.filter("image_id = class_id").select("class_id").distinct()
    asked = members.filter(is_query).select("class_id")
    one = images.select(F.col("image_id").cast("long").alias("image_id"), "image").join(first, F.col("image_id") == F.col("class_id"), "left_semi").dropDuplicates(["image_id"])
    one = materialise(one, "image-distinct")
    everything = materialise(describe(one, decode), "image-corners")
    wanted = one.join(asked.distinct(), F.col("image_id") == F.col("class_id"), "left_semi")
    queries = materialise(describe(wanted, decode_query, QUERY_SCALES), "image-queries")
    return members, asked, materialise(search(queries, everything), "image-found")


def op2_image_copies(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Edited copies of the images of every 50th embedding, searched among the images of all embeddings; a row for each image."""
    images = table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("image_id"), F.col("embedding").alias("image"))
    return by_image(*copies_of(images, F.col("image_id") % 50 == 0, wave_image, _wave_copy))
