"""Media columns: local image descriptors find cropped or edited copies.

1. Images are grey rasters, enlarged to a working size. In a pyramid of SCALES every local maximum of the corner response is a
   keypoint, oriented by the centroid of its surroundings; 125 binary tests near it and 128 further out turn with it.
2. Hamming tables: the near bits are five words, each a table. A keypoint of one image at full size meets one of another at any
   scale if a word agrees (near bits at most 4 apart are certain to) and no more than FAR_BITS of the far bits differ. A copy
   cropped and enlarged again is met by its own shrunken keypoints.
3. Consensus: a meeting proposes a turn, a ratio and a shift. Images link if, laid over each other by it, their cells agree:
   Fisher's transform of their correlation, by the share of the first that is covered (at least
   OVERLAP), reaches AGREE: a correlation of 0.69 if all is covered, 0.94 for a half.

Equal rasters are one image from the start. A word gives its meetings with one of its rows first, as many as it has rows; when
links so far are components, those between different components, all of them: what is left out lies inside a component already,
and components are what is returned. No link between two of them is lost. Words of up to `few` rows are read from the points again
for it; what commoner ones hold is written, and the largest component of such a word does not meet itself.

Defined results: a null, empty or ragged raster, and one without a keypoint, is linked with its equals only; repeated rows are one
component; a row without image_id gets the component of its equals, or null; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import common
from .components import label_components, merge_components

SCALES = (1.0, 0.87, 0.76, 0.66)
#: Least relative corner response, half widths of suppression, border, near and far patch.
RESPONSE, NEAR, MARGIN, PATCH, AROUND = 0.02, 1, 3, 9, 20
WORDS, WIDTH = 5, 25
#: Far bits, of 128, that a meeting may differ in; what cells must agree to; rows of a word above which it is common.
FAR_BITS, AGREE, OVERLAP, FEW = 23, 0.85, 0.35, 32
#: Cells a side when images are laid over each other; pixels a side kept for it.
GRID, THUMB = 16, 16
_rng = np.random.default_rng(20)


def _tests(n: int, radius: int) -> np.ndarray:
    """Two points a test, around the keypoint."""
    return np.clip(_rng.normal(0, radius / 2, (n, 4)), -radius + 1, radius - 1).astype(np.float32)


TESTS = np.concatenate([_tests(WORDS * WIDTH, PATCH), _tests(128, AROUND)])


def smooth(a: np.ndarray) -> np.ndarray:
    """Binomial blur over the last two axes, edges repeated."""
    for axis in (-1, -2):
        p = np.pad(a, [(0, 0)] * (a.ndim + axis) + [(1, 1)] + [(0, 0)] * (-axis - 1), mode="edge")
        n = a.shape[axis]
        take = lambda k: np.take(p, range(k, k + n), axis)  # noqa: B023, E731
        a = 0.25 * take(0) + 0.5 * take(1) + 0.25 * take(2)
    return a


def resize(a: np.ndarray, height: int, width: int) -> np.ndarray:
    """Bilinear, over the last two axes."""
    def grid(n, m):
        x = np.clip((np.arange(m) + 0.5) * n / m - 0.5, 0, n - 1)
        lo = np.minimum(x.astype(int), max(0, n - 2))
        return lo, np.minimum(lo + 1, n - 1), (x - lo).astype(np.float32)

    y0, y1, fy = grid(a.shape[-2], height)
    x0, x1, fx = grid(a.shape[-1], width)
    rows = a[..., y0, :] * (1 - fy)[:, None] + a[..., y1, :] * fy[:, None]
    return rows[..., x0] * (1 - fx) + rows[..., x1] * fx


def corner_response(a: np.ndarray) -> np.ndarray:
    gy, gx = np.gradient(a, axis=(-2, -1))
    xx, yy, xy = smooth(smooth(gx * gx)), smooth(smooth(gy * gy)), smooth(smooth(gx * gy))
    return xx * yy - xy * xy - 0.05 * (xx + yy) ** 2


def lerp(a: np.ndarray, n: np.ndarray, y: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Values of rasters n at broken places, the border repeated."""
    h, w = a.shape[1:]
    y, x = np.clip(y, 0, h - 1.001), np.clip(x, 0, w - 1.001)
    iy, ix = y.astype(np.int32), x.astype(np.int32)
    fy, fx = (y - iy).astype(np.float32), (x - ix).astype(np.float32)
    at = (n * h + iy) * w + ix
    flat = a.reshape(-1)
    top = flat[at] * (1 - fx) + flat[at + 1] * fx
    return top * (1 - fy) + (flat[at + w] * (1 - fx) + flat[at + w + 1] * fx) * fy


def keypoints(images: np.ndarray) -> tuple[np.ndarray, ...]:
    """(image, x, y, angle, scale number, words, far bits in two longs) of a batch of equal-sized rasters; x, y as shares of a side."""
    out = []
    disc = np.mgrid[-PATCH : PATCH + 1, -PATCH : PATCH + 1].reshape(2, -1)
    disc = disc[:, (disc**2).sum(0) <= PATCH * PATCH]
    for level, scale in enumerate(SCALES):
        h, w = (max(2 * MARGIN + 3, round(n * scale)) for n in images.shape[1:])
        a = smooth(smooth(smooth(images if scale == 1 else resize(images, h, w)))).astype(np.float32)
        r = corner_response(a)
        peak = r.copy()
        for dy in range(-NEAR, NEAR + 1):
            for dx in range(-NEAR, NEAR + 1):
                if dy or dx:
                    peak = np.maximum(peak, np.roll(r, (dy, dx), (1, 2)))
        best = r.max(axis=(1, 2), keepdims=True)
        inside = np.zeros(r.shape[1:], bool)
        inside[MARGIN:-MARGIN, MARGIN:-MARGIN] = True
        n, y, x = np.nonzero((r >= peak) & (r > RESPONSE * best) & (best > 1e-12) & inside)
        # the peak of a parabola through each maximum and its neighbours: places finer than a pixel
        bend = lambda low, high: np.clip((high - low) / np.maximum(2 * (2 * r[n, y, x] - low - high), 1e-12), -0.5, 0.5)  # noqa: B023, E731
        fy, fx = y + bend(r[n, y - 1, x], r[n, y + 1, x]), x + bend(r[n, y, x - 1], r[n, y, x + 1])
        for lo in range(0, len(n), 4000):
            nn, yy, xx = (v[lo : lo + 4000] for v in (n, fy, fx))
            patch = lerp(a, nn[:, None], yy[:, None] + disc[0], xx[:, None] + disc[1])
            angle = np.arctan2((patch * disc[0]).sum(1), (patch * disc[1]).sum(1))
            c, s = np.cos(angle)[:, None], np.sin(angle)[:, None]
            read = lambda px, py: lerp(a, nn[:, None], yy[:, None] + px * s + py * c, xx[:, None] + px * c - py * s)  # noqa: B023, E731
            bits = read(TESTS[:, 0], TESTS[:, 1]) < read(TESTS[:, 2], TESTS[:, 3])
            words = bits[:, : WORDS * WIDTH].reshape(-1, WORDS, WIDTH) @ (1 << np.arange(WIDTH, dtype=np.int64))
            far = np.packbits(bits[:, WORDS * WIDTH :], axis=1).view(">u8").astype(np.uint64).view(np.int64)
            out.append((nn, (xx + 0.5) / w, (yy + 0.5) / h, angle, np.full(len(nn), level), words, far[:, 0], far[:, 1]))
    if not out:
        return (np.zeros(0, int), *(np.zeros(0) for _ in range(3)), np.zeros(0, int), np.zeros((0, WORDS), np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64))
    return tuple(np.concatenate([o[i] for o in out]) for i in range(8))


def pack_place(x: np.ndarray, y: np.ndarray, angle: np.ndarray, level: np.ndarray) -> np.ndarray:
    """A keypoint's place in one long: 15 bits each for x and y, 16 for the angle, 8 for the scale."""
    fixed = lambda v, b: np.clip(np.floor(v * (1 << b)), 0, (1 << b) - 1).astype(np.int64)
    return fixed(x, 15) << 40 | fixed(y, 15) << 24 | fixed(np.mod(angle / (2 * np.pi), 1), 16) << 8 | level


def unpack_place(p: np.ndarray) -> tuple[np.ndarray, ...]:
    return ((p >> 40) & 0x7FFF) / 32768.0, ((p >> 24) & 0x7FFF) / 32768.0, ((p >> 8) & 0xFFFF) * (2 * np.pi / 65536), p & 0xFF


def agreement(one: np.ndarray, two: np.ndarray, p: np.ndarray, q: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Correlation of two images' cells, the second laid over the first as its keypoint q on p; and the share that is covered."""
    (x1, y1, t1, _), (x2, y2, t2, level) = unpack_place(p), unpack_place(q)
    ratio, turn = 1 / np.array(SCALES)[level], t2 - t1
    c, s = (ratio * np.cos(turn))[:, None], (ratio * np.sin(turn))[:, None]
    g = (np.arange(GRID) + 0.5) / GRID
    gy, gx = (v.ravel() for v in np.meshgrid(g, g, indexing="ij"))
    dx, dy = gx - x1[:, None], gy - y1[:, None]
    u, v = x2[:, None] + c * dx - s * dy, y2[:, None] + s * dx + c * dy
    n, side = np.arange(len(p))[:, None], one.shape[1]
    inside = (u >= 0) & (u <= 1) & (v >= 0) & (v <= 1)
    a = lerp(one, n, np.broadcast_to(gy * side - 0.5, u.shape), np.broadcast_to(gx * side - 0.5, u.shape))
    side = two.shape[1]
    b = lerp(two, n, v * side - 0.5, u * side - 0.5)
    k = np.maximum(inside.sum(1), 1)
    a, b = (np.where(inside, z - (np.where(inside, z, 0).sum(1) / k)[:, None], 0) for z in (a, b))
    return (a * b).sum(1) / np.sqrt(np.maximum((a * a).sum(1) * (b * b).sum(1), 1e-12)), inside.mean(1)


def agrees(one: np.ndarray, two: np.ndarray, p: np.ndarray, q: np.ndarray) -> np.ndarray:
    """The less is covered, the more of it must agree: Fisher's transform of the correlation, by the share."""
    r, share = agreement(one, two, p, q)
    return (np.arctanh(np.clip(r, -0.999, 0.999)) * share >= AGREE) & (share >= OVERLAP)


def stretched(pixels: np.ndarray) -> np.ndarray:
    """Rasters between 0 and 1, whatever their brightness and contrast."""
    a = np.nan_to_num(pixels, nan=0.0, posinf=0.0, neginf=0.0)
    low, high = a.min(axis=(1, 2), keepdims=True), a.max(axis=(1, 2), keepdims=True)
    return (a - low) / np.maximum(high - low, 1e-12)


def _whole(p: list | None, side: int) -> bool:
    return p is not None and len(p) == side * side and None not in p


PRINTS = pa.schema([("image_id", pa.int64()), ("fp", pa.binary()), ("pixels", pa.list_(pa.float32()))])


def fingerprints(images: DataFrame, side: int) -> DataFrame:
    """Each image with a fingerprint of its pixels; pixels are kept if they make a raster."""

    def work(batches):
        for b in batches:
            pixels = b.column(1).to_pylist()
            raw = [np.asarray([np.nan if v is None else v for v in p or []], np.float32).tobytes() + bytes([p is None]) for p in pixels]
            yield common.batch(PRINTS, b.column(0).cast(pa.int64()), [xxhash.xxh3_128_digest(r) for r in raw], [p if _whole(p, side) else None for p in pixels])

    return images.select("image_id", "pixels").mapInArrow(work, "image_id long, fp binary, pixels array<float>")


POINTS = pa.schema([("image", pa.int64()), ("n_points", pa.int32()), ("thumb", pa.binary()), ("place", pa.int64()), ("far", pa.int64()), ("rim", pa.int64()), ("words", pa.list_(pa.int32()))])


def points_table(images: DataFrame, side: int, zoom: int) -> DataFrame:
    """Rows of keypoints, and one row an image (place null) with its small raster and the number of its points at full size."""

    def work(batches):
        for b in batches:
            ids = b.column(0).to_numpy()
            for lo in range(0, len(ids), 256):
                part = ids[lo : lo + 256]
                a = stretched(np.array(b.column(1)[lo : lo + 256].to_pylist(), np.float32).reshape(-1, side, side))
                n, x, y, angle, level, words, far, rim = keypoints(resize(a, side * zoom, side * zoom))
                small = np.rint(255 * (a if side <= THUMB else resize(a, THUMB, THUMB))).astype(np.uint8)
                count = np.bincount(n[level == 0], minlength=len(part)).astype(np.int32)
                none = [None] * len(part)
                yield common.batch(POINTS, part, count, [t.tobytes() for t in small], none, none, none, none)
                none = [None] * len(n)
                lists = pa.ListArray.from_arrays(pa.array(np.arange(len(n) + 1) * WORDS, pa.int32()), pa.array(words.ravel().astype(np.int32)))
                yield common.batch(POINTS, part[n], none, none, pack_place(x, y, angle, level), far, rim, lists)

    return images.select("image", "pixels").mapInArrow(work, "image long, n_points int, thumb binary, place long, far long, rim long, words array<int>")


MET = ("image", "place", "far", "rim")


def meetings(left: DataFrame, right: DataFrame, *columns: str, condition=None) -> DataFrame:
    """Pairs of rows of one word whose bits are near enough: the left one at full size, the right one at any scale."""
    r = right.select("word", *(F.col(c).alias(f"{c}2") for c in (*MET, *columns)))
    bits = lambda c: F.bit_count(F.col(c).bitwiseXOR(F.col(f"{c}2")))
    full = F.col("place2").bitwiseAND(255) == 0
    # two points at full size meet twice; once is enough
    test = (F.col("image") != F.col("image2")) & (~full | (F.col("image") < F.col("image2")))
    test = test & (bits("far") + bits("rim") <= FAR_BITS)
    test = test if condition is None else test & condition
    l = left.where(F.col("place").bitwiseAND(255) == 0)
    return l.join(r, "word").where(test).select(F.col("image").alias("a"), F.col("image2").alias("b"), F.col("place").alias("p"), F.col("place2").alias("q"))


def seat_of(full: Column) -> Column:
    """The row at full size that stands for its word: the least by a hash of the image."""
    return F.min_by(F.when(full, F.struct(*MET)), F.when(full, F.struct(F.xxhash64("image"), "place")))


def first_meetings(rare: DataFrame) -> DataFrame:
    """Meetings of the rows of rare words with the seat of their word: in place, as all of such a word is few rows."""
    full = F.col("place").bitwiseAND(255) == 0
    rows = rare.withColumn("x", seat_of(full).over(Window.partitionBy("word")))
    bits = lambda c: F.bit_count(F.col(c).bitwiseXOR(F.col(f"x.{c}")))
    rows = rows.where((F.col("image") != F.col("x.image")) & (bits("far") + bits("rim") <= FAR_BITS))
    left = full & (F.col("image") < F.col("x.image"))  # the lesser one at full size is laid under the other
    pick = lambda c, y, z: F.when(left, F.col(y)).otherwise(F.col(z)).alias(c)
    return rows.select(pick("a", "image", "x.image"), pick("b", "x.image", "image"), pick("p", "place", "x.place"), pick("q", "x.place", "place"))


def proposals(met: DataFrame) -> DataFrame:
    """One meeting for each transform (turns of 30 degrees, shifts of an eighth of a side) that a pair of images is proposed."""
    angle = lambda c: F.shiftright(c, 8).bitwiseAND(0xFFFF)
    share = lambda c, k: F.shiftright(c, k).bitwiseAND(0x7FFF) / 32768.0
    turn = F.pmod(angle("q") - angle("p"), F.lit(65536)) * (2 * np.pi / 65536)
    ratio = F.element_at(F.array(*(F.lit(1 / s) for s in SCALES)), (F.col("q").bitwiseAND(255) + 1).cast("int"))
    u = share("q", 40) - ratio * (F.cos(turn) * share("p", 40) - F.sin(turn) * share("p", 24))
    v = share("q", 24) - ratio * (F.sin(turn) * share("p", 40) + F.cos(turn) * share("p", 24))
    cell = F.struct(F.col("q").bitwiseAND(255).alias("s"), F.floor(turn * (6 / np.pi)).alias("t"), F.floor(u * 8).alias("u"), F.floor(v * 8).alias("v"))
    return met.groupBy("a", "b", F.xxhash64(cell).alias("cell")).agg(F.min(F.struct("p", "q")).alias("m")).select("a", "b", "m.p", "m.q")


def consensus(met: DataFrame, thumbs: DataFrame) -> DataFrame:
    """Pairs of images (a, b) that agree under some proposed transform."""
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64())])

    def work(batches):
        for b in batches:
            for lo in range(0, b.num_rows, 4096):
                s = b.slice(lo, 4096)
                one, two = (np.frombuffer(b"".join(s.column(i).to_pylist()), np.uint8).astype(np.float32) for i in (4, 5))
                side = int(round((len(one) / s.num_rows) ** 0.5))
                ok = agrees(one.reshape(-1, side, side), two.reshape(-1, side, side), s.column(2).to_numpy(), s.column(3).to_numpy())
                yield common.batch(schema, s.column(0).to_numpy()[ok], s.column(1).to_numpy()[ok])

    t = lambda c: thumbs.select(F.col("image").alias(c), F.col("thumb").alias(f"thumb_{c}"))
    rows = proposals(met).join(t("a"), "a").join(t("b"), "b").select("a", "b", "p", "q", "thumb_a", "thumb_b")
    return rows.mapInArrow(work, "a long, b long").distinct()


def match(images: DataFrame, side: int, zoom: int = 4, few: int = FEW) -> DataFrame:
    """image_id, n_points (at full size), component_id (smallest image_id it is linked with, over any number of links), n_images."""
    common.ship(images.sparkSession)
    rows = common.cut(fingerprints(images, side))
    first = rows.groupBy("fp").agg(F.min("image_id").alias("rep"), F.first("pixels", ignorenulls=True).alias("pixels"))
    table = common.cut(points_table(first.where("rep IS NOT NULL AND pixels IS NOT NULL").select(F.col("rep").alias("image"), "pixels"), side, zoom))
    thumbs = table.where("place IS NULL").select("image", "thumb", "n_points")
    points, words = table.where("place IS NOT NULL"), F.posexplode("words").alias("t", "w")
    spread = lambda rows, *more: rows.select(*MET, *more, words).select((F.shiftleft(F.col("t").cast("long"), 32) + F.col("w")).alias("word"), *MET, *more)
    cells = spread(points)
    sizes = cells.groupBy("word").agg(F.count("*").alias("n"))
    common_words = common.cut(sizes.where(F.col("n") > few).select("word"))
    hot = common.cut(cells.join(common_words, "word", "left_semi"))
    # one row of each word stands for it at first
    seats = hot.groupBy("word").agg(seat_of(F.col("place").bitwiseAND(255) == 0).alias("s")).where("s IS NOT NULL").select("word", "s.*")
    rare = cells.join(common_words, "word", "left_anti")
    links = common.cut(consensus(first_meetings(rare).unionAll(meetings(seats, hot)).unionAll(meetings(hot, seats)), thumbs))
    labels = label_components(links)
    # what words hold of other components meets now, rare words first
    label, apart = lambda c: labels.select(F.col("node").alias("image"), F.col("label").alias(c)), F.col("label") != F.col("label2")
    known = spread(points.join(label("known"), "image", "left").withColumn("label", F.coalesce("known", "image")), "label")
    rare = known.join(common_words, "word", "left_anti")
    more = common.cut(consensus(meetings(rare, rare, "label", condition=apart), thumbs))
    common.forget(common_words)
    labels = merge_components(labels, more)
    told = hot.join(label("label"), "image", "left").withColumn("label", F.coalesce("label", "image"))
    told = common.cut(told)
    common.forget(hot)
    per = told.groupBy("word", "label").agg(F.count("*").alias("n"))
    most = per.groupBy("word").agg(F.max(F.struct("n", "label")).alias("m"), F.count("*").alias("k")).where("k > 1").select("word", F.col("m.label").alias("most"))
    held = common.cut(told.join(most, "word"))
    rest = held.where("label <> most")
    met = meetings(rest, held, "label", condition=apart).unionAll(meetings(held.where("label = most"), rest, "label", condition=apart))
    last = common.cut(consensus(met, thumbs))
    labels = merge_components(labels, last)
    common.forget(told, held, links, more, last)
    named = rows.join(first.select("fp", "rep"), "fp").select("image_id", "rep")
    named = named.join(thumbs.select(F.col("image").alias("rep"), "n_points"), "rep", "left").join(labels.select(F.col("node").alias("rep"), "label"), "rep", "left")
    named = named.select("image_id", F.coalesce("n_points", F.lit(0)).cast("long").alias("n_points"), F.coalesce("label", "rep").alias("component_id"))
    sizes = named.groupBy(F.col("component_id").alias("c")).agg(F.count("*").alias("n_images"))
    return named.join(sizes, F.col("component_id").eqNullSafe(F.col("c"))).drop("c")
