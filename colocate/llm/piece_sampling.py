"""Sentence-piece encoding by sampled segmentations without replacement, and decoding.

A text is a lattice: a space opens a unit, units hold characters, arcs are vocabulary pieces (or a character's bytes where no
piece has it), and a segmentation is a path. A path's probability is its pieces' product, normalised over all paths by a backward
pass. Gumbel top-k: every path has its log-probability plus Gumbel noise, and the k largest are k distinct draws without
replacement. A* search finds them top-down: the maximum over all paths is drawn first and handed to one sampled path; what
branches off that path at each node is one open set whose maximum is a Gumbel of its mass, truncated by the value handed down.
The best open set is split next. Only nodes on emitted paths are ever looked at, all units of many documents at a time.

Distinct units are analysed once per block of documents. All noise comes from the row key, the draw and the place, so a row
gives the same draws on any executor. Decoding joins pieces and bytes and is exact for every text.

The vocabulary is a public BPE model, whose scores are merge ranks: a piece's weight is Zipf's law of its rank. A space always
opens a unit, so the few pieces with a space behind their first character (14 of the given model) can stand nowhere and are left out, as would be
pieces of more than LONGEST characters (the model has none).

Defined results: null and empty texts have one segmentation, without pieces; a text with fewer than k segmentations gives all it has;
a null key is a key of its own; repeated rows give equal draws; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import math
from dataclasses import dataclass
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .bytewise import BASE, INVERSE, U, batches_of, lengths, mix, powers, release
from .common import pick

MODEL_PATH = "/opt/tokenizers/piece_bpe_32k.model"
BLOCK_BYTES = 1 << 20
SPACE_MARK, HIDDEN_MARK = 0x2581, 0x110001
ZIPF_SHIFT = 2.7
#: Log-weight of a character spelt in bytes, below every piece's.
BYTES_WEIGHT = -20.0
LONGEST = 16
PREFIX = -2


@dataclass
class Pieces:
    """The vocabulary with a hash table over its pieces."""

    bytes_of: list[bytes]
    byte_ids: list[int]
    keys: np.ndarray
    values: np.ndarray
    weight: np.ndarray
    shift: int
    probes: int

    def find(self, key: np.ndarray) -> np.ndarray:
        """Piece of each key, PREFIX for what only begins one, -1 for none."""
        slot = ((key * U(0x9E3779B97F4A7C15)) >> U(self.shift)).astype(np.int64)
        there = self.values[slot]
        hit = self.keys[slot] == key
        out = np.where(hit, there, np.int32(-1))
        left = np.flatnonzero(~hit & (there != -1))
        for step in range(1, self.probes):
            if not len(left):
                break
            at = (slot[left] + step) & (len(self.keys) - 1)
            hit = self.keys[at] == key[left]
            out[left[hit]] = self.values[at[hit]]
            left = left[~hit & (self.values[at] != -1)]
        return out


def load_pieces(path: str = MODEL_PATH, theta: float = 1.0) -> Pieces:
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path)
    n = model.vocab_size()
    names = [model.id_to_piece(k) for k in range(n)]
    byte_ids, texts, usable = [0] * 256, [b""] * n, []
    for k, name in enumerate(names):
        if model.is_byte(k):
            byte_ids[int(name[3:5], 16)] = k
            texts[k] = bytes([int(name[3:5], 16)])
        elif not (model.is_control(k) or model.is_unknown(k)):
            texts[k] = name.replace("▁", " ").encode()
            if "▁" not in name[1:] and (model.get_score(k) > -1e8 or name == "▁") and len(name) <= LONGEST:
                usable.append(k)
    weight = np.zeros(n)
    weight[usable] = [-theta * math.log(min(max(-model.get_score(k), 0), n) + ZIPF_SHIFT) for k in usable]  # a lone space has no rank: the last
    entries = {names[k][:m]: PREFIX for k in usable for m in range(1, len(names[k]))}
    entries.update({names[k]: k for k in usable})
    bits = max(4, (3 * len(entries)).bit_length())
    keys, values = np.zeros(1 << bits, dtype=U), np.full(1 << bits, -1, dtype=np.int32)
    probes = 1
    with np.errstate(over="ignore"):
        for name, k in entries.items():
            codes = np.array([ord(c) for c in name], dtype=U)
            key = (mix(codes + U(1)) * powers(BASE, len(codes))).sum(dtype=U)  # no code may count as nothing
            slot, step = int((key * U(0x9E3779B97F4A7C15)) >> U(64 - bits)), 1
            while values[slot] != -1:
                slot, step = (slot + 1) & ((1 << bits) - 1), step + 1
            keys[slot], values[slot], probes = key, k, max(probes, step)
    return Pieces(texts, byte_ids, keys, values, weight, 64 - bits, probes + 1)


@dataclass
class Lattice:
    """Arcs of many units, by node; a unit's nodes are the places of its characters in ``codes``."""

    codes: np.ndarray
    starts: np.ndarray  # first node of each unit
    end: np.ndarray  # node behind the unit, for each node
    arc_from: np.ndarray  # first arc of each node, and one more
    arc_to: np.ndarray
    piece: np.ndarray  # -1: bytes of the character
    upto: np.ndarray  # probability of the node's arcs up to this one
    log_p: np.ndarray


def lattice(units: list[str], pieces: Pieces) -> Lattice:
    codes = np.frombuffer(("▁" + "▁".join(units)).encode("utf-32-le", "surrogatepass"), dtype=np.uint32).copy()
    size = np.array([len(u) + 1 for u in units], dtype=np.int64)
    starts = np.cumsum(size) - size
    hidden = codes == SPACE_MARK
    hidden[starts] = False
    codes[hidden] = HIDDEN_MARK
    n = len(codes)
    end = np.repeat(starts + size, size)
    cum = np.zeros(n + 1, dtype=U)
    np.cumsum(mix(codes.astype(U) + U(1)) * powers(BASE, n), out=cum[1:])
    back = powers(INVERSE, n + 1)
    live = np.arange(n, dtype=np.int32)
    end32 = end.astype(np.int32)
    filled = np.zeros(n + 1, dtype=np.int32)
    found = []
    for length in range(1, LONGEST + 1):
        live = live[end32[live] - live >= length]
        if not len(live):
            break
        got = pieces.find((cum[live + length] - cum[live]) * back[live])
        rows, named = (live, np.maximum(got, -1)) if length == 1 else (live[got >= 0], got[got >= 0])
        found.append((rows, length, named, filled[rows]))
        filled[rows] += 1
        live = live[got != -1]
    arc_from = np.zeros(n + 1, dtype=np.int64)
    np.cumsum(filled[:n], out=arc_from[1:])
    arc, to, piece = (np.empty(int(arc_from[-1]), dtype=np.int32) for _ in range(3))
    for rows, length, got, rank in found:  # by node, shorter arcs first
        at = arc_from[rows] + rank
        arc[at], to[at], piece[at] = rows, rows + length, got
    weight = np.where(piece >= 0, pieces.weight[piece], BYTES_WEIGHT)
    # backward pass: nodes by their distance to the end of the unit
    total = np.zeros(n + 1)
    left = end32[arc] - arc
    longest = int(left.max(initial=0))
    by_distance = np.argsort(left.astype(np.uint8 if longest < 256 else np.uint16 if longest < 65536 else np.int32), kind="stable")
    edge = np.flatnonzero(np.r_[True, np.diff(left[by_distance]) != 0, True])
    last = to == end32[arc]
    for a, b in zip(edge[:-1], edge[1:], strict=True):
        rows = by_distance[a:b]
        value = weight[rows] + np.where(last[rows], 0.0, total[to[rows]])
        node = arc[rows]
        new = np.flatnonzero(np.r_[True, node[1:] != node[:-1]])
        top = np.maximum.reduceat(value, new)
        count = np.diff(np.r_[new, len(node)])
        total[node[new]] = top + np.log(np.add.reduceat(np.exp(value - np.repeat(top, count)), new))
    log_p = weight + np.where(last, 0.0, total[to]) - total[arc]
    p = np.cumsum(np.exp(log_p))
    upto = p - np.r_[0.0, p][arc_from[arc]]
    upto[arc_from[1:] - 1] = 2.0
    return Lattice(codes, starts, end, arc_from, to, piece, upto, np.minimum(log_p, 0.0))


def uniform(seed: np.ndarray, *salts) -> np.ndarray:
    """Uniform in (0, 1) from seeds and small salts."""
    with np.errstate(over="ignore"):
        salt = np.zeros(1, dtype=U)
        for s in salts:
            salt = salt * U(0xD1342543DE82EF95) + np.asarray(s).astype(U) + U(1)
        x = mix(seed + salt * U(0x9E3779B97F4A7C15))
    return ((x >> U(12)).astype(np.float64) + 0.5) * 2.0**-52


def walk(lat: Lattice, node: np.ndarray, seed: np.ndarray, draw: int) -> tuple[np.ndarray, np.ndarray]:
    """Sample each unit from the given node to its end: arcs in order, and how many of each unit."""
    count = np.zeros(len(node), dtype=np.int64)
    live, rounds = np.flatnonzero(node >= 0), []
    node = node.copy()
    step = 0
    while len(live):
        u = uniform(seed[live], draw, step)
        arc = lat.arc_from[node[live]]
        wrong = np.flatnonzero(u > lat.upto[arc])
        while len(wrong):
            arc[wrong] += 1
            wrong = wrong[u[wrong] > lat.upto[arc[wrong]]]
        rounds.append((live, arc))
        count[live] = step + 1
        to = lat.arc_to[arc]
        open_ = to < lat.end[node[live]]
        node[live] = to
        live = live[open_]
        step += 1
    offset = np.cumsum(count) - count
    arcs = np.empty(int(count.sum()), dtype=np.int64)
    for k, (rows, arc) in enumerate(rounds):
        arcs[offset[rows] + k] = arc
    return arcs, count


def truncated(mass: np.ndarray, top: np.ndarray, u: np.ndarray) -> np.ndarray:
    """Gumbel of log-mass ``mass``, given that it stays below ``top``."""
    with np.errstate(over="ignore", divide="ignore", invalid="ignore"):
        out = mass - np.log(np.exp(mass - top) - np.log(u))
        return np.where(np.isneginf(mass), -np.inf, np.where(mass - top > 600, top, out))


@dataclass
class Draw:
    """An emitted path and the open sets along its own part: it shares the first ``shared`` arcs with an earlier one."""

    arcs: np.ndarray
    unit: np.ndarray  # unit of the text, of each arc
    value: float
    before: np.ndarray  # log-probability before each arc
    log_p: float  # of the whole path
    opened: np.ndarray  # maximum of what branches off before each arc; -inf where it belongs to an earlier path
    taken: dict[int, list[int]]


def sample_block(keys: list[int], texts: list[str], k: int, pieces: Pieces) -> list[list[tuple[np.ndarray, float, float, float]]]:
    """For each text its draws, best first: piece ids, log-probability, perturbed value, log of the inclusion probability."""
    split = [t.split(" ") for t in texts]
    size = np.array([len(u) for u in split], dtype=np.int64)
    every = list(chain.from_iterable(split))
    index = {u: n for n, u in enumerate(dict.fromkeys(every))}
    units = np.fromiter(map(index.__getitem__, every), dtype=np.int64, count=len(every))
    units_of = np.split(units, np.cumsum(size)[:-1])
    lat = lattice(list(index), pieces)
    del split, every, index
    seeds = mix(np.array([key & (1 << 64) - 1 for key in keys], dtype=U) ^ U(0x5851F42D4C957F2D))
    node_of_arc = np.repeat(np.arange(len(lat.codes)), np.diff(lat.arc_from))
    # the first draw of all texts at once
    start = lat.starts[units]
    inner = np.arange(len(start)) - np.repeat(np.cumsum(size) - size, size)
    seed_of = lambda rows, no: mix(np.repeat(seeds, rows) + no.astype(U) * U(0xD1342543DE82EF95))
    arcs, count = walk(lat, start, seed_of(size, inner), 0)
    edge = np.r_[0, np.cumsum(count)][np.r_[0, np.cumsum(size)]]
    unit = np.repeat(inner, count)
    single = lat.arc_from[1:] - lat.arc_from[:-1] == 1

    def finish(who, edge, arcs, unit, value, shared, draw) -> list[Draw]:
        """The paths arcs[edge[n]:edge[n + 1]] of texts who[n], with the maxima of what branches off behind the shared arcs."""
        count = np.diff(edge)
        of, log_p = np.repeat(np.arange(len(who)), count), lat.log_p[arcs]
        total = np.cumsum(log_p)
        base = np.r_[0.0, total][edge[:-1]]
        before = total - log_p - base[of]
        inner = np.arange(len(arcs)) - edge[:-1][of]
        with np.errstate(divide="ignore"):
            rest = before + np.log(-np.expm1(log_p))
        rest[single[node_of_arc[arcs]]] = -np.inf
        opened = truncated(rest, value[of], uniform(seeds[who][of], draw, inner, 77))
        opened[inner < shared[of]] = -np.inf
        ends = np.r_[0.0, total][edge[1:]] - base
        return [Draw(arcs[x:y], unit[x:y], float(value[n]), before[x:y], float(ends[n]), opened[x:y], {}) for n, (x, y) in enumerate(zip(edge[:-1].tolist(), edge[1:].tolist(), strict=True))]

    top = -np.log(-np.log(uniform(seeds, 999)))
    everyone = np.arange(len(texts))
    draws = [[x] for x in finish(everyone, edge, arcs, unit, top, np.zeros(len(texts), dtype=np.int64), 0)]
    for turn in range(1, k):
        # split the best open set of each text
        chosen = []
        for d, own in enumerate(draws):
            if len(own) < turn:
                continue
            best = max(own, key=lambda x: x.opened.max(initial=-np.inf))
            at = int(best.opened.argmax()) if len(best.opened) else -1
            if at < 0 or np.isneginf(best.opened[at]):
                continue
            value, node = float(best.opened[at]), int(node_of_arc[best.arcs[at]])
            used = best.taken.setdefault(at, [int(best.arcs[at])])
            free = [x for x in range(int(lat.arc_from[node]), int(lat.arc_from[node + 1])) if x not in used]
            share = np.exp(lat.log_p[free] - lat.log_p[free].max())
            u = float(uniform(seeds[d : d + 1], turn, at, 55)[0])
            arc = free[min(int(np.searchsorted(np.cumsum(share) / share.sum(), u)), len(free) - 1)]
            used.append(arc)
            rest = np.array([best.before[at] + (np.logaddexp.reduce(lat.log_p[left]) if (left := [x for x in free if x != arc]) else -np.inf)])
            best.opened[at] = truncated(rest, np.array([value]), uniform(seeds[d : d + 1], turn, at, 66))[0]
            chosen.append((d, best, at, arc, value, node))
        if not chosen:
            break
        rows, numbers, nodes = [], [], []
        for d, best, at, arc, _, node in chosen:
            u0 = int(best.unit[at])
            later = lat.starts[units_of[d][u0 + 1 :]]
            to = int(lat.arc_to[arc])
            nodes.append(np.r_[to if to < lat.end[node] else -1, later].astype(np.int64))
            numbers.append(np.arange(u0, u0 + len(nodes[-1])))
            rows.append(np.full(len(nodes[-1]), seeds[d], dtype=U))
        flat = np.concatenate(numbers)
        got, count = walk(lat, np.concatenate(nodes), mix(np.concatenate(rows) + flat.astype(U) * U(0xD1342543DE82EF95)), turn)
        size = np.array([len(x) for x in nodes])
        edge = np.r_[0, np.cumsum(count)][np.r_[0, np.cumsum(size)]]
        unit = np.repeat(flat, count)
        new_arcs, new_unit = [], []
        for j, (_, best, at, arc, _, _) in enumerate(chosen):
            new_arcs += [best.arcs[:at], [arc], got[edge[j] : edge[j + 1]]]
            new_unit += [best.unit[: at + 1], unit[edge[j] : edge[j + 1]]]
        shared = np.array([c[2] + 1 for c in chosen])
        ends = np.r_[0, np.cumsum(shared + np.diff(edge))]
        made = finish(np.array([c[0] for c in chosen]), ends, np.concatenate(new_arcs).astype(np.int64), np.concatenate(new_unit), np.array([c[4] for c in chosen]), shared, turn)
        for (d, *_), x in zip(chosen, made, strict=True):
            draws[d].append(x)
    return [[_emit(lat, pieces, x, max(float(y.opened.max(initial=-np.inf)) for y in own)) for x in own] for own in draws]


def _emit(lat: Lattice, pieces: Pieces, draw: Draw, threshold: float) -> tuple[np.ndarray, float, float, float]:
    ids = lat.piece[draw.arcs]
    spelt = np.flatnonzero(ids < 0)
    if len(spelt):
        parts, at = [], 0
        node = lat.arc_to[draw.arcs[spelt]] - 1
        for row, code in zip(spelt.tolist(), lat.codes[node].tolist(), strict=True):
            parts += [ids[at:row], np.array([pieces.byte_ids[x] for x in chr(SPACE_MARK if code == HIDDEN_MARK else code).encode("utf-8", "surrogatepass")], dtype=np.int32)]
            at = row + 1
        ids = np.concatenate([*parts, ids[at:]])
    log_p = draw.log_p
    x = log_p - threshold
    inclusion = 0.0 if x > 4 else x if x < -30 else math.log(-math.expm1(-math.exp(x)))
    return ids.astype(np.uint16), log_p, draw.value, inclusion


def decode_bytes(ids, pieces: Pieces) -> bytes:
    """The UTF-8 bytes of a piece sequence's text."""
    joined = b"".join(map(pieces.bytes_of.__getitem__, np.asarray(ids).tolist()))
    return joined[1:] if joined[:1] == b" " else joined


def decode(ids, pieces: Pieces) -> str:
    return decode_bytes(ids, pieces).decode("utf-8", "surrogatepass")


def unpack_ids(packed: bytes) -> np.ndarray:
    return np.frombuffer(packed, dtype="<u2")


SCHEMA = "doc_id long, draw int, n_pieces long, ids binary, log_prob double, perturbed double, log_inclusion double"


def sampled_encodings(docs: DataFrame, k: int = 2, theta: float = 1.0, model_path: str = MODEL_PATH, digest: bool = False) -> DataFrame:
    """k distinct segmentations of every document, one row each; ids are packed as little-endian 16-bit numbers.

    digest: instead of the ids their SHA-256, and whether decoding them gives the text back.
    """
    shared = docs.sparkSession.sparkContext.broadcast(load_pieces(model_path, theta))  # of the vocabulary's size

    def run(batches):
        pieces = shared.value
        for batch in batches:
            ids, texts = batch.column(0), batch.column(1)
            for a, b in batches_of(lengths(texts), BLOCK_BYTES):
                keys, some = ids.slice(a, b - a).to_pylist(), [x or "" for x in texts.slice(a, b - a).to_pylist()]
                full = [j for j, x in enumerate(some) if x]
                got = dict(zip(full, sample_block([keys[j] if keys[j] is not None else -(1 << 62) for j in full], [some[j] for j in full], k, pieces), strict=True)) if full else {}
                rows = []
                for j, text in enumerate(some):
                    raw = text.encode("utf-8", "surrogatepass") if digest else b""
                    for n, (path, log_p, value, inclusion) in enumerate(got.get(j, [(np.zeros(0, dtype=np.uint16), 0.0, 0.0, 0.0)])):
                        packed = path.astype("<u2").tobytes()
                        tail = (hashlib.sha256(packed).hexdigest(), decode_bytes(path, pieces) == raw) if digest else (packed,)
                        rows.append((keys[j], n + 1, len(path), *tail, log_p, value, inclusion))
                types = [pa.int64(), pa.int32(), pa.int64(), *([pa.string(), pa.bool_()] if digest else [pa.binary()]), pa.float64(), pa.float64(), pa.float64()]
                yield pa.RecordBatch.from_arrays([pa.array(c, type=t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names=names)
            release()

    schema = SCHEMA.replace("ids binary", "ids_sha256 string, round_trip boolean") if digest else SCHEMA
    names = [f.split()[0] for f in schema.split(", ")]
    return pick(docs, "doc_id", "text").mapInArrow(run, schema)
