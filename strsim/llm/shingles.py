"""Word shingles as 64-bit hashes, and the signatures of their sets, by numpy."""

from __future__ import annotations

import numpy as np

from .blocks import Block, row_slices, run_hashes, splitmix

SHINGLE = 5
_U = np.uint64
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def shingle_sets(block: Block, size: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """(cuts, hashes): the distinct shingles of each text, ascending, those of text i at cuts[i]:cuts[i+1].

    Words are runs of bytes other than ASCII white space, A-Z lower-cased. A text with fewer words than a shingle
    has its whole sequence as one; without words it has none.
    """
    starts, ends, row = block.words()
    h = run_hashes(_LOWER[block.data], starts, ends, seed=8)
    cuts = row_slices(row, block.n)
    count = np.diff(cuts)
    whole = np.zeros(0, dtype=np.uint64)
    with np.errstate(over="ignore"):
        if len(h) >= size:
            n = len(h) - size + 1
            whole = np.full(n, size, dtype=np.uint64)
            for k in range(size):
                whole = splitmix(whole * _U(0x9E3779B97F4A7C15) + h[k : k + n])
        out, sizes = [], np.zeros(block.n, dtype=np.int64)
        for i, (a, c) in enumerate(zip(cuts.tolist(), count.tolist(), strict=False)):
            if c >= size:
                own = np.sort(whole[a : a + c - size + 1])
                keep = np.ones(len(own), dtype=bool)
                np.not_equal(own[1:], own[:-1], out=keep[1:])
                own = own[keep]
            elif c:
                own = np.full(1, c, dtype=np.uint64)
                for k in range(a, a + c):
                    own = splitmix(own * _U(0x9E3779B97F4A7C15) + h[k : k + 1])
            else:
                continue
            sizes[i] = len(own)
            out.append(own)
    return np.concatenate([[0], np.cumsum(sizes)]), np.concatenate(out) if out else np.zeros(0, dtype=np.uint64)


def digests(cuts: np.ndarray, hashes: np.ndarray, salt: int = 0xA24BAED4963EE407) -> np.ndarray:
    """A 64-bit digest of each set (0 for empty ones): equal sets have equal digests. Another salt gives one that is independent."""
    with np.errstate(over="ignore"):
        sums = np.concatenate([[_U(0)], np.cumsum(splitmix(hashes ^ _U(salt)), dtype=np.uint64)])
        n = np.diff(cuts).astype(np.uint64)
        d = splitmix(sums[cuts[1:]] - sums[cuts[:-1]] + n * _U(0x9FB21C651E98DF25))
    return np.where(n > 0, d, _U(0))


#: Least 64-bit words of a parity sketch; larger sets have a power of two that gives each element two bits or more.
SKETCH_WORDS = 4


def sketches(cuts: np.ndarray, hashes: np.ndarray) -> list[bytes]:
    """Parity sketches: bit b tells whether an odd number of elements falls on b.

    An element that only one of two sets has flips one bit, so the bits in which two sketches
    differ never outnumber the elements in which the sets differ. Folding a sketch in half gives the
    sketch of half the width.
    """
    with np.errstate(over="ignore"):
        at = splitmix(hashes + _U(0x5851F42D4C957F2D))
    out = []
    for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
        words = max(SKETCH_WORDS, 1 << max(0, -(-(b - a) // 32) - 1).bit_length())
        bits = np.bincount((at[a:b] & _U(words * 64 - 1)).astype(np.int64), minlength=words * 64) & 1
        out.append(np.packbits(bits.astype(np.uint8)).tobytes())
    return out


def matrix(sketch: np.ndarray, bytes_: int) -> np.ndarray:
    """Sketches of one width or twice it as rows of 64-bit words of the given width."""
    flat = np.frombuffer(b"".join(sketch), dtype=np.uint64)
    rows = flat.reshape(len(sketch), -1)
    while rows.shape[1] * 8 > bytes_:
        half = rows.shape[1] // 2
        rows = rows[:, :half] ^ rows[:, half:]
    return rows


#: The least size of a set that can link with a set other than its equal, at 80 percent; where the bands begin.
LEAST_SET = 4
#: Largest over smallest set of a size band; neighbouring bands overlap, so that sets which may link share one.
BAND_RATIO = 2.0
#: Up to so many possible differences, signatures are pairs of parts; beyond, single parts, which then hold enough elements each.
PAIRED_REACH = 7
#: Parts of the domain beyond those that differences could reach, where signatures are single parts: so many, and one more in SPARE_SHARE of them.
SPARE_PARTS, SPARE_SHARE = 2, 20
#: Times that the domain is parted anew, each time for the sets whose elements lie in too few parts.
LEVELS = 3


def element_signatures(hashes: np.ndarray) -> np.ndarray:
    return splitmix(hashes ^ _U(0x3C6EF372FE94F82B))


def _parted(cuts: np.ndarray, hashes: np.ndarray, use: np.ndarray, band: np.ndarray, most: np.ndarray, reach: np.ndarray, level: int, percent: int):
    """(set, signature) of the sets in use by one parting of the domain, and which of them lie in too few parts."""
    n = np.diff(cuts)
    single = reach > PAIRED_REACH
    parts = np.where(single, reach + 1 + SPARE_PARTS + reach // SPARE_SHARE, reach + 2).astype(np.uint64)
    row = np.repeat(np.arange(len(n))[use], n[use])
    el = np.repeat(cuts[:-1][use] - (np.cumsum(n[use]) - n[use]), n[use]) + np.arange(len(row))
    h = hashes[el] if not level else splitmix(hashes[el] + _U(level))
    p = ((h >> _U(32)) * parts[row]) >> _U(32)
    if level:  # at level 0 the parts ascend within a set, as its hashes do
        order = np.lexsort((p, row))
        p, el = p[order], el[order]
    new = np.ones(len(row), dtype=bool)
    new[1:] = (row[1:] != row[:-1]) | (p[1:] != p[:-1])
    at = np.flatnonzero(new)
    r, part = row[at], p[at]
    # what each part in use holds, with its place
    held = splitmix(np.add.reduceat(splitmix(hashes[el]), at) + part * _U(0x9E3779B97F4A7C15)) if len(at) else np.zeros(0, dtype=np.uint64)
    frame = splitmix((band[r] + 1).astype(np.uint64) * _U(0xC2B2AE3D27D4EB4F) + _U(level))
    # every pair of parts of which one is in use: the other is in use too, or is empty
    rows, sigs = [r[single[r]]], [splitmix(held + frame)[single[r]]]
    first = np.searchsorted(r, np.arange(len(n)))
    for k in np.unique(reach[use & ~single]).tolist():
        mine = use & ~single & (reach == k)
        own = np.flatnonzero(mine[r])
        grid = np.zeros((int(mine.sum()), k + 2), dtype=np.uint64)  # 0: an empty part
        place = np.cumsum(mine) - 1
        grid[place[r[own]], part[own].astype(np.int64)] = held[own]
        who = np.flatnonzero(mine)
        for x in range(k + 2):
            for y in range(x + 1, k + 2):
                some = (grid[:, x] != 0) | (grid[:, y] != 0)
                rows.append(who[some])
                sigs.append(splitmix(splitmix(grid[some, x] + _U(x * 64 + y)) + grid[some, y] + frame[first[who[some]]]))
    partner = np.minimum(np.floor(most + 1e-9).astype(np.int64), n * 100 // percent)
    in_use = np.bincount(r, minlength=len(n))
    return rows, sigs, use & (in_use * (100 + percent) <= (n + partner) * (100 - percent))


def signatures(cuts: np.ndarray, hashes: np.ndarray, percent: int) -> tuple[np.ndarray, np.ndarray]:
    """(set, signature) of sets whose intersection may be percent of their union.

    PartEnum: in a band of sizes up to `most`, two linked sets differ in at most
    k = 2 * most * (100 - percent) / (100 + percent) elements. The hashed domain is parted, and subsets of the parts are
    enumerated: a signature is what a set holds in one subset. Of k + 2 parts at least two are untouched by the
    differences, so linked sets share the signature of a pair of parts; where k is large single parts hold enough
    elements, and of k + 1 parts and some to spare at least one is untouched. Sets too small to link with any but
    their equals have no signature.

    Empty subsets give no signature, as nearly all sets would share it. So linked sets could have none in
    common if all parts that they agree on were empty; then every part in use holds a difference, and both
    sets use no more parts than they can have differences. The domain is parted anew for sets of which that is
    true, as for both of such a pair it is. What LEVELS partings leave, a set in many thousands, gets its first elements
    in hash order, as many as linked sets cannot both do without: no linked pair is without a common signature.
    """
    n = np.diff(cuts)
    step = BAND_RATIO * percent / 100
    base = LEAST_SET if percent >= 80 else 1
    band0 = np.floor(np.log(np.maximum(n, base) / base) / np.log(step) + 1e-12).astype(np.int64)
    rows, sigs = [np.zeros(0, dtype=np.int64)], [np.zeros(0, dtype=np.uint64)]
    left = np.zeros(len(n), dtype=bool)
    with np.errstate(over="ignore"):
        for lower in range(int(np.ceil(np.log(BAND_RATIO) / np.log(step)))):
            band = band0 - lower
            most = BAND_RATIO * base * step ** band.astype(float)
            reach = np.floor(2 * np.floor(most + 1e-9) * (100 - percent) / (100 + percent) + 1e-9).astype(np.int64)
            use = (n >= base) & (band >= 0) & (n <= most + 1e-9)
            for level in range(LEVELS):
                if use.any():
                    r, s, use = _parted(cuts, hashes, use, band, most, reach, level, percent)
                    rows += r
                    sigs += s
            left |= use
        if left.any():
            row = np.repeat(np.arange(len(n)), n)
            place = np.arange(len(hashes)) - cuts[:-1][row]
            prefix = n - (n * percent + 99) // 100 + 1
            el = np.flatnonzero(left[row] & (place < prefix[row]))
            sigs.append(element_signatures(hashes[el]))
            rows.append(row[el])
    return np.concatenate(rows), np.concatenate(sigs)


def intersection(a: np.ndarray, b: np.ndarray) -> int:
    return len(np.intersect1d(a, b, assume_unique=True))
