"""Simple-8b: runs of small integers packed into 64-bit words, vectorised with numpy.

The top four bits of a word select how many values of which width its other sixty
bits hold; the first value lies in the lowest bits. Selector 15 is an escape: the
next word is one value of up to 64 bits, as it is. Values are packed in blocks of
``BLOCK``, each from a word of its own, whose offset is kept, so that blocks are
encoded side by side and any block can be decoded alone.
"""

from __future__ import annotations

import numpy as np

BLOCK = 256
#: Values and bits a value, by selector. Fixed values of the format.
SHAPES = ((60, 1), (30, 2), (20, 3), (15, 4), (12, 5), (10, 6), (8, 7), (7, 8), (6, 10), (5, 12), (4, 15), (3, 20), (2, 30), (1, 60))
ESCAPE = 15
_COUNTS = np.array([n for n, _ in SHAPES] + [0, 1], dtype=np.int64)


def encode(values: np.ndarray, run: int = 512 * BLOCK) -> tuple[np.ndarray, np.ndarray]:
    """(words, offsets): uint64 words and, for each block and the end, its first word.

    ``run`` values, a whole number of blocks, are laid out at a time, to stay in cache.
    """
    done = [_encode(values[at : at + run]) for at in range(0, len(values), run)]
    if not done:
        return np.zeros(0, np.uint64), np.zeros(1, np.int64)
    sizes = np.cumsum([0, *(len(w) for w, _ in done)])
    return np.concatenate([w for w, _ in done]), np.concatenate([*(o[:-1] + s for (_, o), s in zip(done, sizes, strict=False)), sizes[-1:]])


def _encode(values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    values = np.ascontiguousarray(values, dtype=np.uint64)
    n = len(values)
    blocks = -(-n // BLOCK)
    flat = np.zeros(blocks * BLOCK + 60, np.uint64)
    flat[:n] = values
    grid = flat[: blocks * BLOCK].reshape(blocks, BLOCK)
    top = int(values.max())
    small = grid.astype(np.uint32) if top < 1 << 32 else grid
    need = np.zeros((blocks, BLOCK), np.uint8)  # the first selector whose fields hold a value
    for _, bits in SHAPES:
        if top < 1 << bits:
            break
        need += small >= small.dtype.type(1 << bits)
    choice = np.full((blocks, BLOCK), ESCAPE, np.uint8)
    place = np.arange(BLOCK, dtype=np.int16)
    for sel in range(len(SHAPES) - 1, -1, -1):  # the widest fields first, so that fuller words win
        count, bits = SHAPES[sel]
        if top < 1 << bits:
            choice[:] = sel
            continue
        wide = np.where(need > sel, place, np.int16(BLOCK + 60))
        stop = np.minimum.accumulate(wide[:, ::-1], axis=1)[:, ::-1]
        fit = stop - place
        choice = np.where(fit >= count, np.uint8(sel), choice)
        if sel and int(fit.max()) < SHAPES[sel - 1][0]:  # narrower fields would need longer runs of smaller values
            break
    width = np.minimum(_COUNTS[choice], BLOCK - place).astype(np.int64)
    jump = (width + place).astype(np.int16)
    heads = np.zeros((blocks, BLOCK), bool)
    rows, at = np.arange(blocks), np.zeros(blocks, np.int64)
    while len(rows):
        heads[rows, at] = True
        at = jump[rows, at].astype(np.int64)
        on = at < BLOCK
        rows, at = rows[on], at[on]
    heads.reshape(-1)[n:] = False
    starts = np.flatnonzero(heads)
    sels = choice.reshape(-1)[starts]
    slots = np.where(sels == ESCAPE, 2, 1)
    ends = np.cumsum(slots)
    words = np.zeros(int(ends[-1]), np.uint64)
    first = ends - slots
    limit = (starts // BLOCK + 1) * BLOCK
    for sel in np.unique(sels):
        mine = sels == sel
        s, w, end = starts[mine], first[mine], limit[mine]
        if sel == ESCAPE:
            words[w] = np.uint64(ESCAPE) << np.uint64(60)
            words[w + 1] = flat[s]
            continue
        count, bits = SHAPES[sel]
        packed = np.full(len(s), int(sel) << 60, np.uint64)
        for k in range(count):
            packed |= np.where(s + k < end, flat[s + k], np.uint64(0)) << np.uint64(k * bits)
        words[w] = packed
    before = np.concatenate([[0], np.cumsum(np.bincount(starts // BLOCK, weights=slots, minlength=blocks))]).astype(np.int64)
    return words, before


def decode(words: np.ndarray, offsets: np.ndarray, n: int) -> np.ndarray:
    """The ``n`` values of all blocks."""
    out = np.zeros(n + 60, np.uint64)
    if not n:
        return out[:0]
    sels = (words >> np.uint64(60)).astype(np.uint8)
    raw = np.zeros(len(words), bool)
    while True:  # a word after an escape is a value, whatever its top bits say
        after = np.zeros(len(words), bool)
        after[1:] = (sels[:-1] == ESCAPE) & ~raw[:-1]
        if (after == raw).all():
            break
        raw = after
    heads = np.flatnonzero(~raw)
    kinds = sels[heads]
    block = np.searchsorted(offsets, heads, side="right") - 1
    counts = _COUNTS[kinds]
    total = np.cumsum(counts) - counts
    lead = np.searchsorted(heads, offsets[:-1])
    starts = total - total[lead][block] + block * BLOCK
    for sel in np.unique(kinds):
        mine = kinds == sel
        w, s = heads[mine], starts[mine]
        if sel == ESCAPE:
            out[s] = words[w + 1]
            continue
        count, bits = SHAPES[sel]
        end = np.minimum((block[mine] + 1) * BLOCK, n)
        mask = np.uint64((1 << bits) - 1)
        for k in range(count):
            here = s + k < end
            if here.all():
                out[s + k] = (words[w] >> np.uint64(k * bits)) & mask
            else:
                out[s[here] + k] = (words[w[here]] >> np.uint64(k * bits)) & mask
    return out[:n]
