"""Context-mixing range coder for token ids.

A group of ids is cut into blocks that are coded from a reset state and carry a checksum each.  Blocks with similar ids,
such as those of one language, share a table; the group's header lists the ids that occur, from the most frequent, the
tables, which say to an eighth of a power of two how often each id occurs, and the table of every block.  Every id is
predicted by three orders.  Order 2 and order 1 remember, for their context, the id that followed last and how often in
a row it was right; order 0 knows the ids' shares from the block's table.  The predictions are mixed into one distribution: the order-2
candidate gets the mass that its confidence has earned in this block, the order-1 candidate its earned part of the rest,
and order 0 the remainder.  The mixed interval drives a range coder with 64-bit state and 32-bit output.  All arithmetic
is on integers, so any machine decodes the same.

Blocks are independent, which is also what makes the coder fast in numpy: a group's blocks advance in step, one id of
each block at a time, and both orders' slots are looked up and updated together.
"""

from __future__ import annotations

import struct
import zlib

import numpy as np

BLOCK = 2048
GROUP = 2048
#: Format marks; a reader refuses anything else.
MAGIC = b"TKC3"
_HEAD = struct.Struct("<4sIIIII")
_U64 = np.uint64
_LOW32, _S32 = _U64((1 << 32) - 1), _U64(32)
CONF = 8
#: Slots for contexts of either order, as a power of two.
SLOTS = 11
#: Bits of an earned mass, of the mixture's total, of order 0's shares, and of both totals together.
EARN, TOTAL, SHARES = 15, 14, 17
WHOLE, _BOTH = 1 << TOTAL, _U64(TOTAL + SHARES)
#: Ids a group may have; a group with more is halved.
MOST_IDS = 1 << (SHARES - 1)
#: Weight of each level, in 1024ths; an id that occurs n times has the level below SEEN * n + 1.
LEVELS = (np.array([1024, 1117, 1218, 1328, 1448, 1579, 1722, 1878], np.int64) << np.arange(28)[:, None]).reshape(-1)
SEEN = 16
#: Tables a group has at most, blocks and ids by distinct id for each at least, blocks they are found on, and rounds of that.
TABLES, BLOCKS_EACH, IDS_EACH, SAMPLE, ROUNDS = 8, 32, 8, 256, 4
#: What an earned mass moves to after a miss and after a hit.
GOAL = np.array([32, 30720], np.int32)
#: What is added to a slot, by its confidence and whether it was right; a wrong candidate of confidence 0 or 1 goes.
STEP = np.array([-(1 << 31) + 8, 1, -(1 << 31) + 8, 1, -1, 1, -2, 1, -2, 1, -3, 1, -3, 1, -4, 0], np.int32)


class _Order0:
    """What the header says: of every id its interval in each table, of every place in a table's shares its id.  All are
    flat; ``first`` and ``base`` are where the table of every block begins in them."""

    def __init__(self, levels: np.ndarray, table: np.ndarray):
        tables, symbols = levels.shape
        if not symbols or symbols > 2 * MOST_IDS or int(levels.max()) >= len(LEVELS) or int(table.max()) >= tables:
            raise ValueError("no token group")
        mass = np.concatenate((np.zeros((tables, 1), np.int64), np.cumsum(LEVELS[levels], axis=1)), axis=1)
        scaled = mass * ((1 << SHARES) - symbols) // mass[:, -1:] + np.arange(symbols + 1)
        self.low, self.width = scaled[:, :-1].astype(np.int32).reshape(-1), np.diff(scaled, axis=1).astype(np.int32).reshape(-1)
        self.at = np.repeat(np.tile(np.arange(symbols, dtype=np.int32), tables), self.width)
        self.first, self.base = table.astype(np.int32) * np.int32(symbols), table.astype(np.int32) << SHARES


def _tables(sym: np.ndarray, times: np.ndarray, rows: int) -> tuple[np.ndarray, np.ndarray]:
    """How often each id occurs in the blocks of each table, and the table of every block.

    Tables are found on a sample of the blocks, each block going to the table that takes fewest bits for it; then all
    blocks are dealt out and counted."""
    n = min(TABLES, rows // BLOCKS_EACH, len(sym) // (IDS_EACH * len(times)))
    if n < 2:
        return times[None], np.zeros(rows, np.uint8)
    share = times / len(sym)

    def bits(count: np.ndarray, ids: np.ndarray, starts: np.ndarray) -> np.ndarray:
        mixed = count / max(count.sum(), 1) * 0.9 + share * 0.1
        return np.add.reduceat((-np.log2(mixed)).astype(np.float32).take(ids), starts)

    whole = len(sym) // BLOCK
    some = sym[: whole * BLOCK].reshape(whole, BLOCK)[:: -(-whole // SAMPLE)]
    flat, starts = some.reshape(-1), np.arange(len(some)) * BLOCK
    # every next table begins with the block that the ones before suit least
    counts, cost = [], []
    for _ in range(n):
        seed = int(np.argmax(np.min(cost, axis=0))) if cost else 0
        counts.append(np.bincount(some[seed], minlength=len(times)))
        cost.append(bits(counts[-1], flat, starts))
    for _ in range(ROUNDS):
        own = np.argmin(cost, axis=0)
        counts = [np.bincount(some[own == k].reshape(-1), minlength=len(times)) for k in range(n)]
        cost = [bits(c, flat, starts) for c in counts]
    starts = np.arange(rows) * BLOCK
    own = np.argmin([bits(c, sym, starts) for c in counts], axis=0)
    _, own = np.unique(own, return_inverse=True)
    each = np.bincount(np.repeat(own * len(times), BLOCK)[: len(sym)] + sym, minlength=(own.max() + 1) * len(times))
    return each.reshape(-1, len(times)), own.astype(np.uint8)


class _Model:
    """State of all blocks of a group, order 2 in the first row of every pair and order 1 in the second.  Tables are flat,
    one stretch for each block and order; a slot is candidate << 3 | confidence."""

    def __init__(self, rows: int, symbols: int):
        at = np.arange(rows, dtype=np.int64)
        self.slots, self.slot_at = np.zeros(2 * rows << SLOTS, np.int32), np.stack((2 * at, 2 * at + 1)) << SLOTS
        # earned masses by confidence and, for order 2, by whether order 1 agrees
        first = np.concatenate((np.repeat(np.linspace(1000, 25000, CONF), 2), np.linspace(750, 20000, CONF))).astype(np.int32)
        self.earn, self.earn_at = np.tile(first, rows), np.stack((at * len(first), at * len(first) + 2 * CONF)).astype(np.int32)
        # of every id the places it gives as the last one, and what it adds as the one before
        own = (np.arange(symbols + 1, dtype=np.int64) * 2654435761 & 0xFFFFFFFF) >> (32 - SLOTS)
        self.own, self.five, self.three = own, own * 5 + 1, own * 3
        self.spot = np.empty((2, rows), np.int64)
        self.before = np.full(rows, self.three[-1])
        self._move(np.full(rows, symbols))

    def _move(self, s: np.ndarray) -> None:
        """The slots of the context that ends with ``s``."""
        two, one = self.spot
        np.add(self.five.take(s), self.before, out=two)
        two &= (1 << SLOTS) - 1
        self.own.take(s, out=one, mode="clip")
        self.spot += self.slot_at
        self.before = self.three.take(s)

    def predict(self) -> None:
        self.slot = self.slots.take(self.spot)
        self.said, self.sure = self.slot >> 3, self.slot & 7
        self.sure *= 2
        two, one = k = self.sure + self.earn_at
        two += self.said[0] == self.said[1]
        one -= self.sure[1] >> 1
        self.key = k.astype(np.int64)
        self.mass = self.earn.take(self.key)
        self.m2 = self.mass[0] >> EARN - TOTAL
        left = WHOLE - self.m2
        self.m1 = left * self.mass[1] >> EARN
        self.rest = left - self.m1

    def learn(self, s: np.ndarray, hit: np.ndarray) -> None:
        """``hit`` is 1 where a candidate was right."""
        moved = self.slot + STEP.take(self.sure + hit)
        self.slots[self.spot] = np.where(moved < 0, s << 3, moved)
        change = GOAL.take(hit)
        change -= self.mass
        change >>= 5
        change[1] *= 1 - hit[0]
        change += self.mass
        self.earn[self.key] = change
        self._move(s)


def encode_group(ids: np.ndarray) -> bytes:
    """Bytes of up to GROUP * BLOCK ids (unsigned 32-bit)."""
    if not len(ids):
        return _HEAD.pack(MAGIC, 0, 0, 0, BLOCK, 0)
    alphabet, sym, times = np.unique(ids, return_inverse=True, return_counts=True) if ids.max() >= 1 << 22 else _counted(ids)
    rows = -(-len(ids) // BLOCK)
    if len(alphabet) > MOST_IDS:  # a single block has fewer
        half = rows // 2 * BLOCK
        return encode_group(ids[:half]) + encode_group(ids[half:])
    each, table = _tables(sym, times, rows)
    order = np.argsort(-times, kind="stable")
    alphabet = alphabet[order]
    levels = (np.searchsorted(LEVELS, each[:, order].astype(np.int64) * SEEN + 1 << 10, "right") - 1).astype(np.uint8)
    rank = np.empty(len(order), np.int32)
    rank[order] = np.arange(len(order), dtype=np.int32)
    sizes = np.full(rows, BLOCK)
    sizes[-1] = len(ids) - BLOCK * (rows - 1)
    grid = np.zeros((rows, BLOCK), np.int32)
    grid.reshape(-1)[: len(ids)] = rank[sym]
    grid = np.ascontiguousarray(grid.T)
    stride = BLOCK + 4  # an id takes up to 26 bits
    words = np.zeros(rows * stride, np.uint32)
    zero, m = _Order0(levels, table), _Model(rows, len(alphabet))
    low, rng, pos = np.zeros(rows, _U64), np.full(rows, (1 << 64) - 1, _U64), np.arange(rows, dtype=np.int64) * stride

    for t in range(int(sizes.max())):
        s = grid[t]
        m.predict()
        right = m.said == s
        hit2, hit1 = right
        first = m.m2 + m.m1
        # order 0's interval, unless a candidate is right
        own = (s + zero.first).astype(np.int64)
        start = zero.low.take(own) * m.rest + (first << SHARES)
        freq = zero.width.take(own) * m.rest
        start, freq = np.where(hit1, m.m2 << SHARES, start), np.where(hit1, m.m1 << SHARES, freq)
        start, freq = np.where(hit2, 0, start), np.where(hit2, m.m2 << SHARES, freq)
        r = rng >> _BOTH
        rng = r * freq.view(np.uint32)
        old = low
        low = old + r * start.view(np.uint32)
        over = low < old
        if over.any():
            # a carry runs back over the words that are full
            at = pos[over]
            while len(at):
                at = at - 1
                words[at] += np.uint32(1)
                at = at[words[at] == 0]
        # a range stays above 2**32 between steps, so a step shifts one word at most
        small = np.flatnonzero(rng <= _LOW32)
        at, tail = pos.take(small), low.take(small)
        words[at] = tail >> _S32
        low[small], rng[small], pos[small] = tail << _S32, rng.take(small) << _S32, at + 1
        m.learn(s, right.view(np.int8))
    for _ in range(2):
        words[pos] = low >> _S32
        low <<= _S32
        pos += 1
    out = [_HEAD.pack(MAGIC, len(ids), rows, len(alphabet), BLOCK, len(levels)), alphabet.astype("<u4").tobytes(), levels.tobytes(), table.tobytes()]
    raw = ids.astype("<u4")
    for r in range(rows):
        body = words[r * stride : pos[r]].astype("<u4").tobytes()
        out.append(struct.pack("<II", len(body), zlib.crc32(raw[r * BLOCK : r * BLOCK + sizes[r]].tobytes())) + body)
    return b"".join(out)


def _counted(ids: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct ids, every id's place among them, and their counts, by counting."""
    times = np.bincount(ids)
    alphabet = np.flatnonzero(times)
    place = np.zeros(len(times), np.int64)
    place[alphabet] = np.arange(len(alphabet))
    return alphabet, place[ids], times[alphabet]


def decode_groups(data: bytes) -> np.ndarray:
    """All ids of one or more groups; raises ValueError where a block's checksum doesn't hold."""
    out, at = [], 0
    while at < len(data):
        part, at = _decode_group(data, at)
        out.append(part)
    return np.concatenate(out) if out else np.empty(0, np.uint32)


def _decode_group(data: bytes, at: int) -> tuple[np.ndarray, int]:
    magic, n, rows, symbols, block, tables = _HEAD.unpack_from(data, at)
    if magic != MAGIC:
        raise ValueError("no token group")
    at += _HEAD.size
    alphabet = np.frombuffer(data, "<u4", symbols, at).astype(np.uint32)
    levels = np.frombuffer(data, np.uint8, tables * symbols, at + 4 * symbols).reshape(tables, symbols)
    at += (4 + tables) * symbols
    table = np.frombuffer(data, np.uint8, rows, at)
    at += rows
    bodies, sums = [], []
    for _ in range(rows):
        size, crc = struct.unpack_from("<II", data, at)
        bodies.append(np.frombuffer(data, "<u4", size // 4, at + 8))
        sums.append(crc)
        at += 8 + size
    if not rows:
        return np.empty(0, np.uint32), at
    stride = max(map(len, bodies)) + 2
    words = np.zeros(rows * stride, np.uint32)
    for r, b in enumerate(bodies):
        words[r * stride : r * stride + len(b)] = b
    zero, m = _Order0(levels, table), _Model(rows, symbols)
    pos = np.arange(rows, dtype=np.int64) * stride
    # the code less the low end
    low, rng = words[pos].astype(_U64) << _S32 | words[pos + 1], np.full(rows, (1 << 64) - 1, _U64)
    pos += 2
    grid = np.zeros((block, rows), np.int32)

    for t in range(min(n, block)):
        m.predict()
        m2, m1 = m.m2 << SHARES, m.m1 << SHARES
        first = m2 + m1
        r = rng >> _BOTH
        v = (low // r).astype(np.int32)
        hit2, none = v < m2, v >= first
        # a damaged block may ask for more than there is; its checksum tells
        own = zero.at.take((v - first) // m.rest + zero.base, mode="clip")
        place = (own + zero.first).astype(np.int64)
        s = np.where(none, own, m.said[1])
        start = np.where(none, zero.low.take(place) * m.rest + first, m2)
        freq = np.where(none, zero.width.take(place) * m.rest, m1)
        s, start, freq = np.where(hit2, m.said[0], s), np.where(hit2, 0, start), np.where(hit2, m2, freq)
        low = low - r * start.view(np.uint32)
        rng = r * freq.view(np.uint32)
        small = np.flatnonzero(rng <= _LOW32)
        at_word = pos.take(small)
        low[small] = low.take(small) << _S32 | words.take(at_word, mode="clip")
        rng[small], pos[small] = rng.take(small) << _S32, at_word + 1
        grid[t] = s
        m.learn(s, (m.said == s).view(np.int8))
    flat = alphabet[np.minimum(grid.T.reshape(-1)[:n], symbols - 1)]
    raw = flat.astype("<u4")
    for r in range(rows):
        if zlib.crc32(raw[r * block : (r + 1) * block].tobytes()) != sums[r]:
            raise ValueError(f"checksum of block {r}")
    return flat, at
