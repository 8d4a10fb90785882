"""Online logistic context mixing over the bits of texts, in blocks of bytes.

A text is read as its words, lower-cased, with a blank after each. A byte is coded bit by bit along a binary code of the byte
values' ranks after the three bytes before, so that likely bytes take few bits. Each bit is predicted in several hashed contexts: the
four and six bytes before it, whatever words they belong to, and the word so far with the whole word before it. A context's table
counts zeros and ones; the counts have a state (how many, how uneven), and each context learns what its states are worth. These
predictions, stretched, are weighed and summed, with weights that a gate chooses by the place in the code and in the word. A last
table, by gate and mixed prediction, refines what comes out.

Learning is online: a block is predicted by what was seen before it, then weights and refining table take a step, and its bits are
counted. Bits of one block do not see each other. What several learners have seen can be merged: counts add up, and so do the
tallies of the refining table; weights are averaged by what they have seen. What states are worth follows from the counts: every counted
bit is set beside the state that its slot has without it.
"""

from __future__ import annotations

import heapq

import numpy as np

BLANK, PRIME = 32, 0x100000001B3
#: Contexts: so many bytes before the bit, then the word with the one before; slots of their tables as powers of two.
ORDERS = (4, 6)
SLOT_BITS = (22, 22, 22)
CONTEXTS = len(SLOT_BITS)
OFFSETS = np.concatenate([[0], np.cumsum([1 << b for b in SLOT_BITS])])
SLOTS = int(OFFSETS[-1])
STATES, SIDES = 256, 16
PLACES, DEPTHS = 4, 6
GATES = PLACES * DEPTHS
#: Rows of ranks.
ROW_BITS = 14
ROWS = 1 << ROW_BITS
#: Bins of a mixed prediction: from -8 to 8 in sixteenths.
BINS, PER_UNIT = 257, 16
BLOCK = 1 << 16
#: Bytes after which the states are read from the counts again: at first often, then each time this many.
REFRESH = 16_000_000
RATE, HELD_STATE, HELD_BIN = 0.1, 8.0, 20.0
#: Blanks before each text of a block, which its first bytes see as context.
PAD = 8
K1, K2, K3 = (np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xBF58476D1CE4E5B9, 0x94D049BB133111EB))
STEP = 0x9E3779B1


def stretch(p: np.ndarray) -> np.ndarray:
    return np.log(p / (1 - p))


def squash(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -20, 20)))


def code_of(times: np.ndarray) -> list[list[tuple[int, int]]]:
    """(node, bit) from the root down of each of 256 symbols, by a code that is short for frequent ones; every symbol has a code."""
    least = max(1.0, float(times.sum()) / 60_000)
    heap = [(max(float(n), least), v, [v]) for v, n in enumerate(times)]
    heapq.heapify(heap)
    bits: list[list[tuple[int, int]]] = [[] for _ in range(256)]
    node = 0
    while len(heap) > 1:
        (n, _, a), (m, number, b) = heapq.heappop(heap), heapq.heappop(heap)
        for bit, side in ((0, a), (1, b)):
            for v in side:
                bits[v].append((node, bit))
        heapq.heappush(heap, (n + m, 256 + node, a + b))
        node += 1
    return [path[::-1] for path in bits]


class Code:
    """Bytes as ranks among what follows the three bytes before, and a binary code of the ranks, in which likely bytes take few bits.

    ``follows``: how often a byte value follows, under row << 8 | value; the three bytes are hashed to ``ROWS`` rows.
    """

    def __init__(self, follows: np.ndarray):
        counts = follows.reshape(ROWS, 256)
        plain = counts.sum(axis=0)
        order = np.argsort(-plain, kind="stable")  # among bytes that never follow, the frequent ones first
        at = order[np.argsort(-counts[:, order], axis=1, kind="stable")]
        self.ranks = np.empty((ROWS, 256), dtype=np.uint8)
        np.put_along_axis(self.ranks, at, np.arange(256, dtype=np.uint8)[None], axis=1)
        self.ranks = self.ranks.ravel()
        paths = code_of(np.bincount(self.ranks, weights=follows, minlength=256))
        self.sizes = np.array([len(p) for p in paths], dtype=np.uint8)
        self.longest = int(self.sizes.max())
        self.nodes = np.zeros((self.longest, 256), dtype=np.uint32)
        self.bits = np.zeros((self.longest, 256), dtype=np.uint8)
        for rank, path in enumerate(paths):
            for d, (node, bit) in enumerate(path):
                self.nodes[d, rank] = (node + 1) * STEP & 0xFFFFFFFF
                self.bits[d, rank] = bit


def rows_of(before: np.ndarray, value: np.ndarray) -> np.ndarray:
    """Places in ``Code.ranks`` of bytes, by the three before (the latest one highest of 24 bits); what stands before a blank counts as a blank."""
    last, middle = before >> np.uint32(16) == BLANK, before >> np.uint32(8) & np.uint32(255) == BLANK
    before = np.where(last, np.uint32(BLANK * 0x010101), np.where(middle, before & np.uint32(0xFFFF00) | np.uint32(BLANK), before))
    before *= np.uint32(STEP)
    before >>= np.uint32(32 - ROW_BITS)
    before <<= np.uint32(8)
    before |= value
    return before.astype(np.int64)


_powers: list[np.ndarray] = []


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if not _powers or len(_powers[0]) < n:
        up, down = (np.full(n, x, dtype=np.uint64) for x in (PRIME, pow(PRIME, -1, 1 << 64)))
        up[0] = down[0] = 1
        _powers[:] = [np.multiply.accumulate(up), np.multiply.accumulate(down)]
    return _powers[0], _powers[1]


class Block:
    """Bytes of one or more texts with their contexts, sorted by the length of their codes, longest first.

    ``lead`` bytes of the first text are only there as context and are not coded.
    """

    def __init__(self, texts: list[bytes], code: Code, lead: int = 0):
        blanks = b" " * PAD
        joined = np.frombuffer(blanks + blanks.join(texts) + blanks, dtype=np.uint8)
        n = len(joined) - PAD
        raw = joined[PAD:]  # blanks after each text come along, uncoded
        sizes = np.array([len(t) for t in texts])
        starts = np.cumsum(sizes + PAD) - sizes - PAD
        latest = np.ndarray((n,), dtype="<u8", buffer=joined, strides=(1,)).copy()  # the eight bytes before, the last one highest
        ends = raw == BLANK
        word = np.cumsum(ends, dtype=np.int32)
        word -= ends
        first = np.concatenate([[0], np.flatnonzero(ends) + 1])[: int(word[-1]) + 1]
        up, down = powers(n + 1)
        sums = np.zeros(n + 1, dtype=np.uint64)
        np.cumsum((raw + np.uint64(1)) * up[:n], out=sums[1:])
        whole = np.full(len(first), BLANK + 1, dtype=np.uint64)  # of the word before each word; at a text's beginning, of a blank
        whole[1:] = (sums[first[1:]] - sums[first[:-1]]) * down[first[:-1]]
        before = whole * K2 - sums[first] * down[first]
        pair = sums[:n] * down[first][word] + before[word]
        rank = code.ranks.take(rows_of((latest >> np.uint64(40)).astype(np.uint32), raw))
        coded = code.sizes.take(rank)
        for start, size in zip(starts, sizes, strict=True):
            coded[start + size : start + size + PAD] = 0
        coded[:lead] = 0
        order = np.argsort(255 - coded, kind="stable")
        self.live = np.cumsum(np.bincount(coded, minlength=code.longest + 1)[::-1])[::-1]  # live[d]: bytes with d bits or more
        order = order[: self.live[1]]
        latest = latest[order]
        self.hashes = [(((latest >> np.uint64(64 - 8 * k)) + np.uint64(k)) * K3 >> np.uint64(32)).astype(np.uint32) for k in ORDERS]
        self.hashes.append((pair[order] * K1 >> np.uint64(32)).astype(np.uint32))
        self.path = rank[order]
        place = order - first[word[order]]
        self.gate = np.minimum(place, PLACES - 1).astype(np.int64)
        self.costs, self.worths = self.gate * (2 * BINS), self.gate * STATES  # places in tables by gate
        text = np.searchsorted(starts, order, side="right") - 1 if len(texts) > 1 else np.zeros(len(order), dtype=np.int64)
        self.text = text


#: What a bit exceeds its predicted chance by: by place in the word, bin and bit, as ``Desk.bins`` counts.
GAPS = np.tile(np.stack([[0, 1] - squash((k - BINS // 2) / PER_UNIT) for k in range(BINS)]).ravel(), PLACES).astype(np.float32)


class Desk:
    """Room for the arrays of a block, used again by the next, so that they stay in the processor's caches."""

    def __init__(self):
        self.size = 0

    def room(self, n: int) -> None:
        if n > self.size:
            self.size = n
            self.node, self.mixed = (np.empty(n, dtype=np.uint32) for _ in range(2))
            self.slot, self.at = (np.empty(n, dtype=np.int64) for _ in range(2))
            self.bit, self.state = (np.empty(n, dtype=np.uint8) for _ in range(2))
            self.z, self.part = (np.empty(n, dtype=np.float32) for _ in range(2))
            self.x = np.empty((CONTEXTS, n), dtype=np.float32)

    def depths(self, block: Block, code: Code):
        """(depth, bytes that have a bit there); their nodes and bits lie on the desk."""
        self.room(len(block.path))
        for d in range(code.longest):
            m = int(block.live[d + 1])
            if not m:
                return
            np.take(code.nodes[d], block.path[:m], out=self.node[:m], mode="clip")
            np.take(code.bits[d], block.path[:m], out=self.bit[:m], mode="clip")
            self.z[:m] = 0
            yield d, m

    def states_at(self, block: Block, i: int, m: int, states: np.ndarray) -> np.ndarray:
        """States of the slots in the table of context i; the slots lie on the desk."""
        mixed_, slot, state = self.mixed[:m], self.slot[:m], self.state[:m]
        np.add(block.hashes[i][:m], self.node[:m], out=mixed_)
        np.right_shift(mixed_, np.uint32(32 - SLOT_BITS[i]), out=mixed_)
        slot[:] = mixed_
        return np.take(states, slot, out=state, mode="clip")

    def bins(self, block: Block, m: int) -> np.ndarray:
        """Places in tables by gate, bin of the mixed prediction, and bit, without the gate's depth."""
        z, at = self.z[:m], self.at[:m]
        np.clip(z, -8, 8, out=z)
        np.multiply(z, np.float32(PER_UNIT), out=self.part[:m])
        self.part[:m] += np.float32(BINS // 2 + 0.5)
        at[:] = self.part[:m]
        at *= 2
        at += self.bit[:m]
        at += block.costs[:m]
        return at


def _states(zeros: np.ndarray, ones: np.ndarray) -> np.ndarray:
    total = zeros + ones
    less = np.minimum(zeros, ones)
    share = np.maximum(less / np.maximum(total, 1), np.float32(2.0**-9))
    half_octaves = 251 - (share.view(np.uint32) >> np.uint32(22)).astype(np.int32)  # 0 from 1/2 on down
    bin_ = np.where(less == 0, SIDES - 1, np.clip(half_octaves, 0, SIDES - 2))
    level = np.searchsorted(np.array([0.5, 1.5, 2.5, 4.5, 8.5, 20.5, 100.5], dtype=np.float32), total).astype(np.int32)
    return (level * 2 * SIDES + (ones > zeros) * SIDES + bin_).astype(np.uint8)


#: States of counts under 16.
FEW = _states(*(x.ravel().astype(np.float32) for x in np.indices((16, 16))))


def states_of(counts: np.ndarray) -> np.ndarray:
    """States of (zeros, ones) counts: how many in eight classes, how uneven in 32."""
    zeros, ones = counts[:, 0], counts[:, 1]
    out = FEW.take(np.minimum(zeros, 15).astype(np.intp) * 16 + np.minimum(ones, 15).astype(np.intp))
    many = np.flatnonzero((zeros | ones) > 15)
    out[many] = _states(zeros[many].astype(np.float32), ones[many].astype(np.float32))
    return out


def even_worths() -> np.ndarray:
    """What a state is worth before anything is learned: the chance of a one, from its class and unevenness."""
    level, rest = np.divmod(np.arange(STATES), 2 * SIDES)
    side, bin_ = np.divmod(rest, SIDES)
    total = np.array([0, 1, 2, 3.5, 6.5, 14, 50, 400])[level]
    less = np.where(bin_ == SIDES - 1, 0, 0.5 * 2.0 ** (-bin_ / 2))
    p = (less * total + 0.4) / (total + 0.8)
    return np.where(side == 1, 1 - p, p)


def tallies_of(counts: np.ndarray) -> np.ndarray:
    """[state, bit]: how often a counted bit was a zero or a one where its slot, without it, has the state."""
    zeros, ones = counts[:, 0].astype(np.int64), counts[:, 1].astype(np.int64)
    out = np.zeros((STATES, 2))
    for bit, times in ((0, zeros), (1, ones)):
        some = np.flatnonzero(times)
        less = counts[some].astype(np.int64)
        less[:, bit] -= 1
        out[:, bit] = np.bincount(states_of(less), weights=times[some], minlength=STATES)
    return out


class Model:
    """Weights and worths: everything beside the counts."""

    def __init__(self):
        self.weights = np.full((GATES, CONTEXTS), 0.25)
        self.squares = np.full((GATES, CONTEXTS), 1e-6)
        self.tallies = np.zeros((CONTEXTS, STATES, 2))
        self.outcomes = np.zeros((GATES, BINS, 2))
        self.seen = 0.0

    def worths(self) -> np.ndarray:
        """Stretched chance of a one by context and state."""
        p = (self.tallies[..., 1] + HELD_STATE * even_worths()) / (self.tallies.sum(axis=2) + HELD_STATE)
        return np.clip(stretch(np.clip(p, 1e-5, 1 - 1e-5)), -8, 8)

    def refined(self) -> np.ndarray:
        """Chance of a one by gate and bin of the mixed prediction: half the prediction, half what came of it."""
        plain = squash((np.arange(BINS) - BINS // 2) / PER_UNIT)
        after = (self.outcomes[..., 1] + HELD_BIN * plain) / (self.outcomes.sum(axis=2) + HELD_BIN)
        return np.clip(0.5 * plain + 0.5 * after, 1e-6, 1 - 1e-6)

    def pack(self) -> bytes:
        """What merges by adding up."""
        return np.concatenate([self.seen * self.weights.ravel(), self.outcomes.ravel(), [self.seen]]).tobytes()

    @classmethod
    def unpack(cls, packed: bytes, tallies: np.ndarray) -> Model:
        made = cls()
        weights, outcomes, seen = np.split(np.frombuffer(packed), np.cumsum([made.weights.size, made.outcomes.size]))
        made.seen, made.tallies = float(seen[0]), tallies
        if made.seen:
            made.weights = weights.reshape(made.weights.shape) / made.seen
        made.outcomes = outcomes.reshape(made.outcomes.shape)
        return made


def bin_of(z: np.ndarray) -> np.ndarray:
    return (np.clip(z, -8, 8) * np.float32(PER_UNIT) + np.float32(BINS // 2 + 0.5)).astype(np.int64)


class Learner:
    """Learns online from blocks of bytes."""

    #: What states are worth is read from every so many slots while learning goes on.
    SPARSE = 16

    def __init__(self, code: Code):
        self.code, self.model = code, Model()
        self.counts = [np.zeros(2 << b, dtype=np.uint32) for b in SLOT_BITS]
        self.states = [np.zeros(1 << b, dtype=np.uint8) for b in SLOT_BITS]
        self.desk = Desk()
        self.fresh, self.due = 0, BLOCK
        self.worths = self.model.worths().astype(np.float32)

    def refresh(self) -> None:
        for i, (counts, states) in enumerate(zip(self.counts, self.states, strict=True)):
            pairs = counts.reshape(-1, 2)
            for start in range(0, len(states), 1 << 16):
                states[start : start + (1 << 16)] = states_of(pairs[start : start + (1 << 16)])
            self.model.tallies[i] = tallies_of(pairs[:: self.SPARSE])
        self.worths = self.model.worths().astype(np.float32)
        self.fresh, self.due = 0, min(REFRESH, 4 * self.due)

    def learn(self, block: Block) -> None:
        model, desk = self.model, self.desk
        weights = model.weights.astype(np.float32)
        pulls = np.zeros((GATES, CONTEXTS))
        chosen = (block.gate == np.arange(PLACES)[:, None]).astype(np.float32)
        for d, m in desk.depths(block, self.code):
            gate, z, part, bit = block.gate[:m], desk.z[:m], desk.part[:m], desk.bit[:m]
            low = min(d, DEPTHS - 1) * PLACES
            for i in range(CONTEXTS):
                state = desk.states_at(block, i, m, self.states[i])
                x = desk.x[i][:m]
                np.take(self.worths[i], state, out=x, mode="clip")
                np.take(weights[low : low + PLACES, i].copy(), gate, out=part, mode="clip")
                part *= x
                z += part
                slot = desk.slot[:m]
                slot *= 2
                slot += bit
                np.add.at(self.counts[i], slot, np.uint32(1))
            at = desk.bins(block, m)
            model.outcomes[low : low + PLACES] += np.bincount(at, minlength=PLACES * BINS * 2).reshape(PLACES, BINS, 2)
            np.take(GAPS, at, out=part, mode="clip")
            pulls[low : low + PLACES] += chosen[:, :m] @ (desk.x[:, :m] * part).T
        model.squares += pulls**2
        model.weights = model.weights + RATE * pulls / np.sqrt(model.squares)
        n = int(block.live[1])
        model.seen += n
        self.fresh += n
        if self.fresh >= self.due:
            self.refresh()


class Scorer:
    """log10 probabilities by frozen states and weights, in single precision. ``states``: those of all contexts, one after the other."""

    def __init__(self, code: Code, model: Model, states: np.ndarray):
        self.code, self.states, self.desk = code, np.split(states, OFFSETS[1:-1]), Desk()
        worths = model.worths()
        # by depth, then by place in the word and state
        self.parts = [(model.weights[:, i, None] * worths[i]).astype(np.float32).reshape(DEPTHS, -1) for i in range(CONTEXTS)]
        p = model.refined()
        self.costs = np.log10(np.stack([1 - p, p], axis=2)).astype(np.float32).reshape(DEPTHS, -1)

    def log10(self, block: Block, texts: int) -> np.ndarray:
        """log10 of the probability of each text's coded bytes."""
        desk, total = self.desk, np.zeros(len(block.path), dtype=np.float32)
        for d, m in desk.depths(block, self.code):
            deep, z, part, at = min(d, DEPTHS - 1), desk.z[:m], desk.part[:m], desk.at[:m]
            for i in range(CONTEXTS):
                np.add(desk.states_at(block, i, m, self.states[i]), block.worths[:m], out=at)
                z += np.take(self.parts[i][deep], at, out=part, mode="clip")
            total[:m] += np.take(self.costs[deep], desk.bins(block, m), out=part, mode="clip")
        return np.bincount(block.text, weights=total, minlength=texts)


#: Bytes before a cut that a long text's next block sees as context.
LEAD = 512


def blocks_of(texts: list[bytes], code: Code, size: int = BLOCK):
    """(block, numbers of its texts): short texts share a block, long ones are cut at fixed places with their latest bytes as context."""
    waiting: list[int] = []
    held = 0
    for number, text in enumerate(texts):
        if not text:
            continue
        if len(text) > size:
            for start in range(0, len(text), size):
                lead = min(start, LEAD)
                yield Block([text[start - lead : start + size]], code, lead), [number]
            continue
        if held + len(text) > size:
            yield Block([texts[i] for i in waiting], code), waiting
            waiting, held = [], 0
        waiting.append(number)
        held += len(text) + PAD
    if waiting:
        yield Block([texts[i] for i in waiting], code), waiting


def follows_of(words: list[bytes], times: np.ndarray) -> np.ndarray:
    """How often bytes follow in words, each word so many times, with blanks around it: see ``Code``."""
    raw = np.frombuffer(b"   " + b" ".join(words) + b" ", dtype=np.uint8)
    before = sum(raw[k : len(raw) - 3 + k].astype(np.uint32) << np.uint32(8 * k) for k in range(3))
    weight = np.repeat(np.asarray(times, dtype=np.float64), np.array([len(w) + 1 for w in words]))
    return np.bincount(rows_of(before, raw[3:]), weights=weight, minlength=ROWS << 8)
