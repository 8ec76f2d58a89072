"""Context-mixing range coder for token ids, many independent blocks side by side.

A frame begins with a seed, which is measured on all of its ids: rows of ids and their shares, in ``_SLOTS`` units each. The
first row is order 0, all ids by their counts, the rarer ones through rows of their own. A row of order 1 belongs to a common
id and lists those that follow it; their shares mix what follows that id with order 0, and ids that it does not list
are reached through order 0. An entry of such a row is a pair of ids, so it also carries the guess of order 2, the id that
mostly follows the pair, and how sure that is. The guess is mixed with the row by a chance that each block adapts for each
sureness as it goes. A 48-bit range coder narrows the resulting interval, 16 bits at a time. Each block starts from its frame's
seed, so any block can be read with the seed alone. Blocks are lanes of NumPy arrays: one step codes one entry of every block.
Ends and sizes of intervals are whole numbers below 2**53, so doubles hold them exactly.
"""

from __future__ import annotations

import struct
import zlib

import numpy as np

MAGIC = b"TKM4"
BLOCK = 1024
LANES = 4096
_MOST_IDS = (1 << 18) - 1
#: Ids below this are counted in a table, others by sorting.
_TABLED = 1 << 20
_BITS = 12
_SLOTS = 1 << _BITS
#: Ids of order 0's first row and of each further one, and ids that have a row of order 1: enough for them in its units.
_DIRECT = _CONTEXTS = 2048
#: Times that an id has to be seen to have a row, a pair to stand in it, and a guess to be made.
_OFTEN, _PAIR, _GUESS = 32, 3, 8
#: A guess of less sureness (eighths) is not made; 0 stands for none.
_LEAST_SURE = 2
#: Chances to start from by sureness, and how they move: never to 0 or 1.
_CHANCES = np.r_[1e-3, (np.arange(1, 8) + 0.5) / 8]
_KEPT, _MISSED, _HIT = 31 / 32, 1e-3 / 32, 0.99 / 32
_SHORT, _WORD, _TOP = float(1 << 32), float(1 << 16), float(1 << 48)


def _portions(weights: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """Whole numbers of at least one near the parts that ``weights`` make of their rows, which sum to ``_SLOTS`` each."""
    if not len(starts):
        return np.zeros(0, dtype=np.int64)
    sizes = np.diff(starts, append=len(weights))
    part = (_SLOTS - sizes) / np.maximum(np.add.reduceat(weights, starts), 1e-300)
    out = (weights * np.repeat(part, sizes)).astype(np.int64) + 1
    # what is left goes to the row's greatest
    greatest = np.maximum.reduceat(out << 32 | np.arange(len(out)), starts) & (1 << 32) - 1
    out[greatest] += _SLOTS - np.add.reduceat(out, starts)
    return out


class Seed:
    """What all blocks of a frame start from: the ids by rank, the most frequent first, and the entries of all rows."""

    def __init__(self, by_rank: np.ndarray, sizes: np.ndarray, listed: np.ndarray, widths: np.ndarray, guesses: np.ndarray, sure: np.ndarray) -> None:
        """``sizes`` of the rows of order 1, the ranks ``listed`` in them after a first entry that leads to order 0, ``widths`` of
        all entries, and for the entries of order 1 the place of the guess in the row that comes next, and its sureness."""
        n = len(by_rank)
        if n > _MOST_IDS:
            raise ValueError(f"more than {_MOST_IDS} different ids in a frame")
        self.written = by_rank, sizes, listed, widths, guesses, sure
        self.by_rank, self.direct = by_rank, min(n, _DIRECT)
        self.more, self.contexts = -(-(n - self.direct) // _DIRECT), len(sizes)
        further = np.minimum(_DIRECT, n - self.direct - _DIRECT * np.arange(self.more))
        lengths = np.r_[self.direct + self.more, further, sizes].astype(np.int64)
        self.first = np.cumsum(lengths) - lengths
        #: entry that leads from each row of order 1 to order 0
        self.leave = self.first[1 + self.more :]
        self.rank = np.full(len(widths), -1, dtype=np.int64)
        self.rank[: self.direct] = np.arange(self.direct)
        zero = n + self.more  # entries of order 0
        self.rank[self.direct + self.more : zero] = np.arange(self.direct, n)
        inner = np.ones(len(widths) - zero, dtype=bool)
        inner[self.leave - zero] = False
        self.rank[zero:][inner] = listed
        row = np.where((self.rank >= 0) & (self.rank < self.contexts), self.rank + 1 + self.more, 0)
        row[self.direct : self.direct + self.more] = 1 + np.arange(self.more)
        begin = np.cumsum(widths) - widths - (np.repeat(np.arange(len(lengths)), lengths) << _BITS)
        #: begin and width in the row; the last stands for a whole row, which a right guess leaves to the row
        self.parts = np.r_[begin, 0] + 1j * np.r_[widths, _SLOTS]
        self.sure = np.zeros(len(widths), dtype=np.int64)
        self.sure[zero:] = sure
        self.guess = np.where(self.sure > 0, self.first[row], -1)
        self.guess[zero:] += np.where(sure > 0, guesses, 0)
        #: eight times the first unit of the row that comes next, plus the sureness
        self.follow = (row << _BITS + 3) + self.sure

    @classmethod
    def of(cls, ids: np.ndarray, starts: np.ndarray) -> tuple[Seed, np.ndarray, np.ndarray]:
        """The seed of a frame's ids, in blocks that begin at ``starts``; its entries in their order, each 16 times its number
        plus twice the sureness of the guess before it, plus one if that is right; and how many there are up to each id."""
        if len(ids) and ids.max() < _TABLED:
            counts = np.bincount(ids)
            distinct = np.flatnonzero(counts)
            counts, where = counts[distinct], ids
            rank = np.zeros(int(distinct[-1]) + 1, dtype=np.int32)
        else:
            distinct, where, counts = np.unique(ids, return_inverse=True, return_counts=True)
            rank = np.zeros(len(distinct), dtype=np.int32)
        order = np.lexsort((distinct, -counts))
        if len(order) > _MOST_IDS:
            raise ValueError(f"more than {_MOST_IDS} different ids in a frame")
        rank[distinct[order] if where is ids else order] = np.arange(len(order))
        ranks, counts = rank.take(where.reshape(-1)), counts[order]
        direct, contexts = min(len(order), _DIRECT), min(_CONTEXTS, int((counts >= _OFTEN).sum()))
        more = -(-(len(order) - direct) // _DIRECT)
        # pairs, the last line and column for all that have no row or stand in none
        wide = direct + 1
        pair = np.minimum(ranks, np.int32(direct))
        pair[1:] += np.minimum(ranks[:-1], np.int32(contexts)) * np.int32(wide)
        pair[starts] = contexts * wide
        seen = np.bincount(pair, minlength=(contexts + 1) * wide).reshape(contexts + 1, wide)[:contexts, :direct]
        left, right = np.nonzero(seen >= np.maximum(_PAIR, counts[:contexts] >> _BITS + 1)[:, None])
        times = seen[left, right]
        sizes = np.bincount(left, minlength=contexts) + 1
        zero = len(order) + more
        leave = zero + np.cumsum(sizes) - sizes
        own = zero + np.arange(len(left)) + left + 1
        weights = np.zeros(zero + len(left) + contexts)
        share = counts / max(1, len(ids))
        weights[:direct], weights[direct + more : zero] = share[:direct], share[direct:]
        weights[direct : direct + more] = np.add.reduceat(share, np.arange(direct, len(order), _DIRECT)) if more else 0
        # order 0 weighs so much in a row that what it gives to ids beyond the row is what they need
        after = np.bincount(left, times, minlength=contexts)
        beyond = 1 - np.bincount(left, share[right], minlength=contexts)
        need = 1 - after / counts[:contexts]
        mixed = np.minimum(need / np.maximum(beyond, 0.1), (1 + need) / 2)
        weights[own] = (1 - mixed[left]) * times / after[left] + mixed[left] * share[right]
        weights[leave] = np.maximum(need, 0)
        rows = np.r_[0, direct + more + np.arange(more) * _DIRECT, leave] if len(order) else leave
        widths = _portions(weights, rows)
        entry = np.full((contexts + 1) * wide, -1, dtype=np.int32)
        entry[left * wide + right] = own
        pair = entry.take(pair)
        guesses, sure = cls._guesses(pair, own, times, widths, zero)
        guesses -= np.where(sure > 0, leave.take(right, mode="clip") if contexts else 0, 0)
        placed = np.zeros((2, len(widths) - zero), dtype=np.int64)
        placed[:, own - zero] = guesses, sure
        seed = cls(distinct[order], sizes, right, widths, *placed)
        return seed, *seed._entries(ranks, pair, starts)

    @staticmethod
    def _guesses(pair: np.ndarray, own: np.ndarray, times: np.ndarray, widths: np.ndarray, zero: int) -> tuple[np.ndarray, np.ndarray]:
        """For each listed pair the entry that mostly comes next, and how sure that is: 0 where a guess is not worth it."""
        n = len(widths)
        whole = np.zeros(n + 1, dtype=np.int64)
        whole[own] = times
        often = whole >= _GUESS
        key = (pair[:-1].astype(np.int64) * n + pair[1:])[often.take(pair[:-1]) & (pair[1:] >= 0)]
        guess, sure = np.zeros(n, dtype=np.int64), np.zeros(n, dtype=np.int64)
        if len(key):
            key.sort()
            at = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
            pairs, seen = key[at], np.diff(at, append=len(key))
            lead = pairs // n
            group = np.flatnonzero(np.r_[True, lead[1:] != lead[:-1]])
            best = np.maximum.reduceat(seen << 32 | np.arange(len(seen)), group) & (1 << 32) - 1
            lead, follow, share = lead[best], pairs[best] % n, seen[best] / whole[lead[best]]
            eighths = np.minimum((share * 8).astype(np.int64), 7)
            good = (eighths >= _LEAST_SURE) & (seen[best] >= _GUESS) & (share * _SLOTS > 1.25 * widths[follow])
            guess[lead[good]], sure[lead[good]] = follow[good], eighths[good]
        return guess[own], sure[own]

    def _entries(self, ranks: np.ndarray, pair: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        lone = np.flatnonzero(pair < 0)
        mine, before = ranks[lone], ranks[lone - 1]
        left = before < self.contexts
        left[np.searchsorted(lone, starts)] = False  # a block's first id has none before it
        deep = mine >= self.direct
        size = np.ones(len(ranks), dtype=np.int8)
        size[lone] += left.astype(np.int8) + deep
        ends = np.cumsum(size, dtype=np.int64)
        out = np.empty(int(ends[-1]) if len(ends) else 0, dtype=np.int32)
        pair[lone] = np.where(deep, mine + self.more, mine)
        out[ends - 1] = pair
        stop = ends[lone]
        out[(stop - size[lone])[left]] = self.leave[before[left]]
        out[stop[deep] - 2] = self.direct + (mine[deep] - self.direct) // _DIRECT
        code = out << 4
        sure = self.sure.astype(np.int32).take(out[:-1])
        heads = ends[starts[1:] - 1] - 1
        sure[heads] = 0
        code[1:] += sure * 2
        (sure,) = sure.nonzero()
        code[1:][sure] += self.guess.take(out.take(sure)) == out.take(sure + 1)
        return code, ends

    def to_bytes(self) -> bytes:
        by_rank, sizes, listed, widths, guesses, sure = self.written
        steps = np.diff(listed, prepend=0) & 0xFFFF  # ranks of a row ascend
        guessed = guesses[sure > 0]
        kinds = [(by_rank, 4), (sizes, 2), (steps, 2), (widths, 2), (sure, 1), (guessed, 2)]
        body = zlib.compress(b"".join(np.ascontiguousarray(np.asarray(p).astype(f"<u{k}")).view(np.uint8).reshape(-1, k).T.tobytes() for p, k in kinds), 6)
        return struct.pack("<6I", len(by_rank), len(sizes), len(listed), len(widths), len(guessed), len(body)) + body

    @classmethod
    def read(cls, frame: bytes, at: int) -> tuple[Seed, int]:
        """The seed written at ``at``, and where it ends."""
        n, contexts, pairs, entries, guessed, size = struct.unpack_from("<6I", frame, at)
        if n > _MOST_IDS:
            raise ValueError("a frame's seed is damaged")
        try:
            raw = zlib.decompress(frame[at + 24 : at + 24 + size])
        except zlib.error as e:
            raise ValueError("a frame's seed is damaged") from e
        parts, spot = [], 0
        kinds = [(n, 4), (contexts, 2), (pairs, 2), (entries, 2), (pairs + contexts, 1), (guessed, 2)]
        if len(raw) != sum(count * k for count, k in kinds):
            raise ValueError("a frame's seed is damaged")
        for count, k in kinds:
            own = np.frombuffer(raw, dtype=np.uint8, count=k * count, offset=spot).reshape(k, count).T
            parts.append(np.ascontiguousarray(own).view(f"<u{k}").reshape(-1).astype(np.int64))
            spot += k * count
        by_rank, sizes, steps, widths, sure, places = parts
        guesses = np.zeros(len(sure), dtype=np.int64)
        guesses[sure > 0] = places
        return cls(by_rank, sizes, np.cumsum(steps) & 0xFFFF, widths, guesses, sure), at + 24 + size


def _quotient(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """``x // y`` of whole numbers up to 2**48, where x / y stays under 2**32: a double tells such quotients from the next whole number."""
    return (x.astype(np.float64, copy=False) / y.astype(np.float64, copy=False)).astype(np.int64)


def _groups(sizes: np.ndarray):
    """Blocks of at most ``LANES``, longest first, so that the lanes still at work are a prefix; and their number at each step."""
    order = np.argsort(-sizes, kind="stable")
    for i in range(0, len(order), LANES):
        group = order[i : i + LANES]
        own = sizes[group]
        yield group, np.searchsorted(-own, -np.arange(int(own[0])), side="left").tolist()


def encode_blocks(code: np.ndarray, starts: np.ndarray, sizes: np.ndarray, seed: Seed) -> list[bytes]:
    """Code the entries of each block on their own."""
    out: list[bytes] = [b""] * len(sizes)
    for group, active in _groups(sizes):
        for i, coded in zip(group.tolist(), _encode(code, starts[group], active, seed)):
            out[i] = coded
    return out


def _chances(chances: np.ndarray, at: np.ndarray, span: np.ndarray, hit: np.ndarray) -> np.ndarray:
    """What the chances at ``at`` cut from spans; afterwards they know whether the guess was right."""
    chance = chances.take(at)
    chances[at] = chance * _KEPT + (hit * _HIT + _MISSED)
    return np.floor(chance * span)


def _encode(code: np.ndarray, starts: np.ndarray, active: list[int], seed: Seed) -> list[bytes]:
    lanes, width = len(starts), len(active) * 2 + 16
    words = np.zeros(lanes * width, dtype=np.int32)
    first = np.arange(lanes, dtype=np.int64) * width + 1
    put, at = first.copy(), starts.copy()
    low, span, chances = np.zeros(lanes), np.full(lanes, _TOP - 1), np.tile(_CHANCES, lanes)
    own_low, own_span, own_put = low, span, put
    parts, whole_row = seed.parts, len(seed.rank) << 4
    for n in active:
        if n < len(at):
            at, own_low, own_span, own_put = at[:n], low[:n], span[:n], put[:n]
        own = code.take(at)
        at += 1
        (guessed,) = (own & 14 > 0).nonzero()
        if len(guessed):
            marks, whole = own.take(guessed), own_span.take(guessed)
            hit = marks & 1
            cut = _chances(chances, (guessed << 3) + (marks >> 1 & 7), whole, hit)
            own_low[guessed] += cut * (1 - hit)
            own_span[guessed] = np.where(hit, cut, whole - cut)
            own[guessed[hit > 0]] = whole_row
        x = own >> 4
        own_span *= 1 / _SLOTS
        np.floor(own_span, out=own_span)
        part = parts.take(x)
        own_low += own_span * part.real
        own_span *= part.imag
        _flush(words, own_put, own_low, own_span)
    for _ in range(3):
        word = np.floor(low / _SHORT)
        words[put] = word
        low = (low - word * _SHORT) * _WORD
        put += 1
    over = np.flatnonzero(words > 0xFFFF)
    while len(over):
        words[over] &= 0xFFFF
        words[over - 1] += 1
        over = over[words[over - 1] > 0xFFFF] - 1
    return [words[a:b].astype("<u2").tobytes() for a, b in zip(first.tolist(), put.tolist())]


def _flush(words: np.ndarray, put: np.ndarray, low: np.ndarray, span: np.ndarray) -> None:
    """Move out 16 bits at a time where the span has become short, with a carry as the bit above them."""
    (short,) = (span < _SHORT).nonzero()
    while len(short):
        own, spot, wide = low.take(short), put.take(short), span.take(short)
        wide *= _WORD
        word = np.floor(own * (1 / _SHORT))
        words[spot] = word
        own -= word * _SHORT
        own *= _WORD
        low[short], span[short] = own, wide
        spot += 1
        put[short] = spot
        short = short[wide < _SHORT]


def decode_blocks(coded: list[bytes], sizes: np.ndarray, seed: Seed) -> list[np.ndarray]:
    """The entries of each block."""
    out: list[np.ndarray] = [np.zeros(0, dtype=np.int32)] * len(coded)
    found = np.repeat(np.arange(len(seed.rank), dtype=np.int32), seed.written[3])
    for group, active in _groups(sizes):
        for i, own in zip(group.tolist(), _decode([coded[i] for i in group.tolist()], sizes[group], active, seed, found)):
            out[i] = own
    return out


def _decode(coded: list[bytes], sizes: np.ndarray, active: list[int], seed: Seed, found: np.ndarray) -> list[np.ndarray]:
    """``found`` is the entry at each unit of each row."""
    lanes, width = len(coded), max(map(len, coded), default=0) // 2 + 3
    words = np.frombuffer(b"".join(c.ljust(2 * width, b"\0") for c in coded), dtype="<u2")
    take = np.arange(lanes, dtype=np.int64) * width
    value = (words[take] * _WORD + words[take + 1]) * _WORD + words[take + 2]
    take += 3
    span, chances = np.full(lanes, _TOP - 1), np.tile(_CHANCES, lanes)
    ends = np.cumsum(sizes)
    at = ends - sizes
    out = np.empty(int(ends[-1]) if lanes else 0, dtype=np.int32)
    parts, follow, whole_row = seed.parts, seed.follow, len(seed.rank)
    base, x, sure = np.zeros(lanes, dtype=np.int64), np.zeros(lanes, dtype=np.int64), np.zeros(lanes, dtype=np.int64)
    own_value, own_span, own_take = value, span, take
    for n in active:
        if n < len(at):
            at, base, x, sure, own_value, own_span, own_take = at[:n], base[:n], x[:n], sure[:n], value[:n], span[:n], take[:n]
        (guessed,) = (sure > 0).nonzero()
        right = guessed
        if len(guessed):
            inner, whole = own_value.take(guessed), own_span.take(guessed)
            chance_at = (guessed << 3) + sure.take(guessed)
            hit = inner < np.floor(chances.take(chance_at) * whole)
            cut = _chances(chances, chance_at, whole, hit)
            own_value[guessed] = inner - cut * ~hit
            own_span[guessed] = np.where(hit, cut, whole - cut)
            right = guessed[hit]
            follows = seed.guess.take(x.take(right))
        own_span *= 1 / _SLOTS
        np.floor(own_span, out=own_span)
        base += _quotient(own_value, own_span)
        x = found.take(base, mode="clip").astype(np.int64)
        if len(right):
            x[right] = whole_row
        part = parts.take(x)
        own_value -= own_span * part.real
        own_span *= part.imag
        if len(right):
            x[right] = follows
        _refill(words, own_take, own_value, own_span)
        out[at] = x
        at += 1
        base = follow.take(x)
        sure = base & 7
        base >>= 3
    return [out[a:b] for a, b in zip((ends - sizes).tolist(), ends.tolist())]


def _refill(words: np.ndarray, take: np.ndarray, value: np.ndarray, span: np.ndarray) -> None:
    (short,) = (span < _SHORT).nonzero()
    while len(short):
        spot, wide, own = take.take(short), span.take(short), value.take(short)
        wide *= _WORD
        own *= _WORD
        own += words.take(spot, mode="clip")
        value[short], span[short] = own, wide
        spot += 1
        take[short] = spot
        short = short[wide < _SHORT]


def write_frames(frames: list[np.ndarray], block: int = BLOCK) -> list[bytes]:
    """Each array of ids as one self-contained frame: magic, block length, seed, blocks with their length, entries, size and CRC-32.

    A frame of more than 262 143 different ids raises ValueError.
    """
    out = []
    for ids in frames:
        starts = np.arange(0, len(ids), block)
        seed, code, upto = Seed.of(ids, starts)
        ends = np.minimum(starts + block, len(ids))
        stops = upto[ends - 1]
        sizes = np.diff(stops, prepend=0)
        bodies = encode_blocks(code, stops - sizes, sizes, seed)
        raw = memoryview(ids.astype("<u4").tobytes())
        heads = [struct.pack("<IIII", b - a, n, len(body), zlib.crc32(raw[4 * a : 4 * b])) for a, b, n, body in zip(starts.tolist(), ends.tolist(), sizes.tolist(), bodies)]
        out.append(MAGIC + struct.pack("<II", block, len(starts)) + seed.to_bytes() + b"".join(heads) + b"".join(bodies))
    return out


def read_frames(frames: list[bytes]) -> list[np.ndarray]:
    """Ids of each frame as unsigned 32-bit integers; a block whose checksum fails raises ValueError."""
    out = []
    for frame in frames:
        if frame[:4] != MAGIC:
            raise ValueError("not a frame of token ids")
        block, n = struct.unpack_from("<II", frame, 4)
        seed, head = Seed.read(frame, 12)
        at = head + 16 * n
        if at > len(frame):
            raise ValueError("a frame of another length than it says")
        coded, lengths, sizes, sums = [], [], [], []
        for i in range(n):
            length, entries, size, crc = struct.unpack_from("<IIII", frame, head + 16 * i)
            if not 0 < length <= block or not length <= entries <= 3 * length:
                raise ValueError("a block's head is damaged")
            coded.append(frame[at : at + size])
            lengths.append(length)
            sizes.append(entries)
            sums.append(crc)
            at += size
        if at != len(frame):
            raise ValueError("a frame of another length than it says")
        known = np.r_[seed.by_rank, 0].astype("<u4")[seed.rank] if len(seed.rank) else np.zeros(0, dtype="<u4")
        final = seed.rank >= 0
        blocks = []
        for own, length, crc in zip(decode_blocks(coded, np.array(sizes, dtype=np.int64), seed), lengths, sums):
            ids = known.take(own if len(own) == length else own[final[own]], mode="clip")
            if len(ids) != length or zlib.crc32(ids.tobytes()) != crc:
                raise ValueError("a block's checksum differs")
            blocks.append(ids)
        out.append(np.concatenate(blocks) if n else np.zeros(0, dtype="<u4"))
    return out
