"""SentencePiece segmentations sampled without replacement, and decoding.

The model's pieces with their scores span a lattice over a text; a segmentation is a path, its
probability the product of its edges', normalised by a backward pass. No piece crosses a space into
the next word, so the text's lattice is a chain of lattices of short units, each built once.

Samples come from a perturbed A* search. Every set of paths has a Gumbel variable that is the maximum of its
members' and located at the set's log mass, so the search bound is exact and each path that is
popped is the next of a Gumbel top-k sample without replacement. Sets are split only along popped paths:
a set is (a prefix, a state, edges that are excluded there). All texts of a batch are walked together, and
every random number is a hash of the row's key and its place, so batches don't matter.
"""

from __future__ import annotations

import heapq
import math
import re
from array import array
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import repeat

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import in_small_batches, long_id, per_process

SPACE = "▁"
_UNIT = re.compile(f"{SPACE}*[^{SPACE}]+|{SPACE}+")
_U64 = np.uint64


@dataclass(frozen=True)
class Sampling:
    """k: samples of each text. temperature: above 1 flatter, below 1 sharper. most_edges: the units' lattices are
    built anew when they hold more edges. batch_units: units that are walked together, or one text's."""

    k: int = 2
    temperature: float = 1.0
    seed: int = 5
    most_edges: int = 6_000_000
    batch_units: int = 80_000


def _mixed(*keys: np.ndarray) -> np.ndarray:
    """Integers to one hash each, by splitmix steps."""
    h = np.zeros(1, _U64)
    for k in keys:
        h = (h ^ np.asarray(k).astype(_U64, copy=False)) + _U64(0x9E3779B97F4A7C15)
        h = (h ^ (h >> _U64(30))) * _U64(0xBF58476D1CE4E5B9)
        h = (h ^ (h >> _U64(27))) * _U64(0x94D049BB133111EB)
        h = h ^ (h >> _U64(31))
    return h


def _hash01(*keys: np.ndarray) -> np.ndarray:
    """Uniform numbers inside (0, 1) from integers."""
    return ((_mixed(*keys) >> _U64(11)).astype(np.float64) + 0.5) * 2.0**-53


def _one01(h: int, key: int) -> float:
    """_hash01 of one hash and one key."""
    h = ((h ^ key) + 0x9E3779B97F4A7C15) % 2**64
    h = (h ^ (h >> 30)) * 0xBF58476D1CE4E5B9 % 2**64
    h = (h ^ (h >> 27)) * 0x94D049BB133111EB % 2**64
    return (((h ^ (h >> 31)) >> 11) + 0.5) * 2.0**-53


def _steps01(h: np.ndarray, keys: np.ndarray) -> np.ndarray:
    """_hash01 of hashes that are mixed already and keys."""
    h = (h ^ keys) + _U64(0x9E3779B97F4A7C15)
    h = (h ^ (h >> _U64(30))) * _U64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> _U64(27))) * _U64(0x94D049BB133111EB)
    return (((h ^ (h >> _U64(31))) >> _U64(11)).astype(np.float64) + 0.5) * 2.0**-53


def _log_sum(logs: np.ndarray) -> float:
    """The log of the sum of masses that are given as logs; minus infinity for none."""
    if not len(logs):
        return -math.inf
    top = float(logs.max())
    return top + math.log(float(np.exp(logs - top).sum()))


def gumbel_below(top: float, location: float, u: float) -> float:
    """A Gumbel variable at a location given that it is below top."""
    return -float(np.logaddexp(-top, -(location - math.log(-math.log(u)))))


class Pieces:
    """A model's pieces with log probabilities.

    Unigram scores are log probabilities. BPE scores are ranks, so pieces get a Zipf law over ranks.
    A character without a piece is spelled in byte pieces, or is the unknown piece.
    """

    def __init__(self, path: str, temperature: float = 1.0):
        from sentencepiece import SentencePieceProcessor

        sp = SentencePieceProcessor(model_file=path)
        n = sp.get_piece_size()
        self.names = [sp.id_to_piece(i) for i in range(n)]
        normal = [i for i in range(n) if not (sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i) or sp.is_unused(i))]
        scores = {i: sp.get_score(i) for i in normal}
        ranks = all(s <= 0 and s == int(s) for s in scores.values())
        order = {i: k for k, i in enumerate(sorted(normal, key=lambda i: (-scores[i], i)))}
        law = (lambda i: -math.log(order[i] + 2.0)) if ranks else (lambda i: scores[i])
        self.log = {self.names[i]: (i, law(i) / temperature) for i in normal}
        self.bytes = {int(self.names[i][3:5], 16): i for i in range(n) if sp.is_byte(i)}
        self.unknown = sp.unk_id()
        self.byte_log = (min(v for _, v in self.log.values()) - 1.0 / temperature) if self.log else -1.0
        self.longest = max(map(len, self.log), default=1)
        self._trie()
        self.size = n
        self.value = [self.names[i].replace(SPACE, " ").encode() if i in order else b"" for i in range(n)]
        for b, i in self.bytes.items():
            self.value[i] = bytes([b])
        self.values = np.array(self.value, object)

    def _trie(self) -> None:
        """Pieces as a table of steps (node, character) to node, sorted, and each node's piece."""
        steps: dict[tuple[int, str], int] = {}
        piece, weight = [-1], [0.0]
        for name, (number, w) in self.log.items():
            node = 0
            for c in name:
                if (node, c) not in steps:
                    steps[node, c] = len(piece)
                    piece.append(-1)
                    weight.append(0.0)
                node = steps[node, c]
            piece[node], weight[node] = number, w
        keys = np.array([(n << 21) | ord(c) for n, c in steps], np.int64)
        order = np.argsort(keys)
        self.step_keys, self.step_to = np.append(keys[order], np.int64(2**62)), np.append(np.array(list(steps.values()), np.int64)[order], 0)
        self.first_step = np.zeros(0x110000, np.int32)
        for (node, c), to in steps.items():
            if node == 0:
                self.first_step[ord(c)] = to
        self.node_piece, self.node_weight = np.array(piece, np.int64), np.array(weight)

    def stepped(self, node: np.ndarray, char: np.ndarray) -> np.ndarray:
        """The node after each step, 0 where there is none."""
        key = (node << 21) | char
        at = np.searchsorted(self.step_keys, key)
        return np.where(self.step_keys[at] == key, self.step_to[at], 0)

    def spelled(self, char: str) -> list[int]:
        if self.bytes:
            return [self.bytes[b] for b in char.encode("utf-8", "surrogatepass")]
        return [self.unknown]

    def decode(self, ids: np.ndarray | list[int]) -> str:
        """The text of ids; the space that encoding puts in front is taken off."""
        raw = b"".join(self.values[ids].tolist()) if len(ids) else b""
        return (raw[1:] if raw[:1] == b" " else raw).decode("utf-8", "replace")


def units(text: str) -> list[str]:
    """The text with a space in front, cut before each run of spaces."""
    if not text:
        return []
    if text[0] != " " and text[-1] != " " and "  " not in text and SPACE not in text:
        return (SPACE + text.replace(" ", " " + SPACE)).split(" ")
    return _UNIT.findall(SPACE + text.replace(" ", SPACE))


class Lattices:
    """Lattices of units as one table of states and edges; state 0 is the end of every unit."""

    def __init__(self, pieces: Pieces, most_edges: int):
        self.pieces, self.most = pieces, most_edges
        self.reset()

    def reset(self) -> None:
        self.start: dict[str, int] = {}
        self.first = array("q", [0, 0])  # edges of state s: first[s] to first[s + 1]
        self.sum, self.next, self.id, self.log = array("d"), array("i"), array("i"), array("d")
        self.kept = (2, 0)
        self.met: set[str] = set()  # units that were built for one call

    def add(self, names: list[str]) -> list[int]:
        """Builds the lattices of new units together and gives the states in which they start.

        A state is a place in a unit, numbered by how far the end is, so that edges lead to lower
        numbers of the same build and the mass of what follows is known: it is summed for all units at
        once, one distance after the other.
        """
        p = self.pieces
        sizes = np.fromiter(map(len, names), np.int64, len(names))
        chars = np.frombuffer("".join(names).encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.int64)
        left = np.repeat(np.cumsum(sizes), sizes) - np.arange(len(chars))  # characters to the unit's end
        order = np.argsort(left.astype(np.uint16) if len(left) and left.max() < 1 << 16 else left, kind="stable")
        base = len(self.first) - 1
        number = np.empty(len(chars) + 1, np.int64)
        number[order] = base + np.arange(len(chars))

        at, node, found = np.arange(len(chars)), np.zeros(len(chars), np.int64), []
        for k in range(p.longest):
            fits = left[at] > k
            at, node = at[fits], node[fits]
            node = p.stepped(node, chars[at + k]) if k else p.first_step[chars].astype(np.int64)
            alive = node > 0
            at, node = at[alive], node[alive]
            ends = p.node_piece[node] >= 0
            found.append((at[ends], k + 1, p.node_piece[node[ends]], p.node_weight[node[ends]]))
            if not len(at):
                break
        single = np.zeros(len(chars), bool)
        single[found[0][0]] = True
        odd = np.flatnonzero(~single)
        width = 1 + (chars[odd] > 0x7F) + (chars[odd] > 0x7FF) + (chars[odd] > 0xFFFF) if p.bytes else np.ones(len(odd), np.int64)
        found.append((odd, 1, p.size + chars[odd], p.byte_log * width))
        # edges are laid out by state, shorter ones first: counted, then put in their places
        many = np.zeros(len(chars), np.int64)
        for start, *_ in found:
            many[start] += 1
        first = np.zeros(len(chars) + 1, np.int64)
        np.cumsum(many[order], out=first[1:])
        free = np.empty(len(chars), np.int64)
        free[order] = first[:-1]
        size = int(first[-1])
        after, piece, weight = np.empty(size, np.int64), np.empty(size, np.int64), np.empty(size)
        for start, length, its_piece, its_weight in found:
            at = free[start]
            after[at] = np.where(left[start] == length, 0, number[start + length])
            piece[at], weight[at] = its_piece, its_weight
            free[start] = at + 1

        mass = np.zeros(len(chars) + 1)  # by state, from base on; the end's is 0 and kept last
        total = np.empty(size)
        cuts = np.searchsorted(left[order], np.arange(1, int(left.max(initial=0)) + 2))
        for low, high in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
            if low == high:
                continue
            e0, e1 = first[low], first[high]
            to = after[e0:e1]
            w = weight[e0:e1] + mass[np.where(to == 0, len(chars), to - base)]
            begin = first[low:high] - e0
            top = np.maximum.reduceat(w, begin)
            many = first[low + 1 : high + 1] - first[low:high]
            m = top + np.log(np.add.reduceat(np.exp(w - np.repeat(top, many)), begin))
            mass[low:high] = m
            # an edge with others beside it is never quite certain, however little mass they have
            total[e0:e1] = np.minimum(w - np.repeat(m, many), np.repeat(np.where(many > 1, -1e-300, 0.0), many))
        many = np.diff(first)
        run = np.cumsum(np.exp(total))
        run -= np.repeat(run[first[:-1]] - np.exp(total[first[:-1]]), many)
        cumulated = np.minimum(run, 1.0)
        cumulated[first[1:] - 1] = 1.0
        for kept, new, kind in ((self.sum, cumulated, np.float64), (self.log, total, np.float64), (self.next, after, np.int32), (self.id, piece, np.int32), (self.first, first[1:] + self.first[-1], np.int64)):
            kept.frombytes(new.astype(kind).tobytes())
        return number[np.cumsum(sizes) - sizes].tolist()

    def states(self, names: list[str]) -> np.ndarray:
        """The state in which each unit starts. A unit that is met for the first time is built for this call
        and the walks that follow it only; forget() takes it off again."""
        out = np.fromiter(map(self.start.get, names, repeat(-1)), np.int64, len(names))
        gaps = np.flatnonzero(out < 0)
        if len(gaps):
            lacking = [names[k] for k in gaps.tolist()]
            counted, before = Counter(lacking), self.met
            stay = [x for x, n in counted.items() if n > 1 or x in before]
            made = dict(zip(stay, self.add(stay), strict=True)) if stay else {}
            self.start.update(made)
            self.kept = (len(self.first), len(self.sum))
            pass_by = list(counted.keys() - made.keys())
            if len(before) > self.most // 20:
                before.clear()
            before.difference_update(stay)
            before.update(pass_by)
            if pass_by:
                made.update(zip(pass_by, self.add(pass_by), strict=True))
            out[gaps] = np.fromiter(map(made.__getitem__, lacking), np.int64, len(lacking))
        return out

    def forget(self) -> None:
        """Takes off what was built to be used once, or everything if there is too much of it."""
        self.a_first = self.a_sum = self.a_next = self.a_id = self.a_log = None
        states, edges = self.kept
        if edges > self.most:
            self.reset()
            return
        del self.first[states:]
        for kept in (self.sum, self.next, self.id, self.log):
            del kept[edges:]

    def arrays(self) -> None:
        """Views for the walk; no unit may be added while they live."""
        self.a_first = np.frombuffer(self.first, np.int64)
        self.a_sum, self.a_log = np.frombuffer(self.sum, np.float64), np.frombuffer(self.log, np.float64)
        self.a_next, self.a_id = np.frombuffer(self.next, np.int32), np.frombuffer(self.id, np.int32)


def walk(t: Lattices, state: np.ndarray, seed: np.ndarray, draw: int) -> tuple[np.ndarray, np.ndarray]:
    """From each state to the end of its unit by the edges' probabilities: (walker, edge), each walker's
    edges together and in order."""
    who = np.flatnonzero(state > 0)
    at, walkers, edges, step = state[who], [], [], 0
    while len(who):
        u = _steps01(seed[who], _U64(draw << 32 | step))
        e = t.a_first[at]
        behind = np.flatnonzero(t.a_sum[e] <= u)  # the last edge's sum is 1
        while len(behind):
            e[behind] += 1
            behind = behind[t.a_sum[e[behind]] <= u[behind]]
        walkers.append(who)
        edges.append(e)
        at = t.a_next[e]
        live = at > 0
        who, at, step = who[live], at[live], step + 1
    if not walkers:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    who, e = np.concatenate(walkers), np.concatenate(edges)
    order = np.argsort(who, kind="stable")
    return who[order], e[order]


@dataclass
class Found:
    """A sampled segmentation: its edges, log probability, perturbed log probability and inclusion."""

    edges: np.ndarray
    ids: np.ndarray
    logs: np.ndarray
    log: float
    perturbed: float
    inclusion: float = 1.0


class Search:
    """The samples of a batch of texts."""

    def __init__(self, t: Lattices, names: list[list[str]], keys: np.ndarray, p: Sampling):
        self.t, self.k = t, p.k
        sizes = np.array([len(x) for x in names], np.int64)
        self.bounds = np.concatenate([[0], np.cumsum(sizes)])
        self.states = t.states([u for x in names for u in x])
        t.arrays()
        place = np.arange(len(self.states)) - np.repeat(self.bounds[:-1], sizes)
        mixed = lambda what: _mixed(keys, np.array([what], _U64))
        self.aside = [(mixed(2 << 40 | s), mixed(3 << 40 | s), mixed(4 << 40 | s)) for s in range(p.k)]
        self.keys, self.seed = keys, _mixed(np.repeat(keys ^ _U64(p.seed * 0x9E3779B97F4A7C15 % 2**64), sizes), place)

    def run(self) -> list[list[Found]]:
        n = len(self.bounds) - 1
        who, edges = walk(self.t, self.states, self.seed, 0)
        ids, logs = self.t.a_id[edges], self.t.a_log[edges]
        cut = np.searchsorted(who, self.bounds)
        unit = who - np.repeat(self.bounds[:-1], np.diff(cut))
        found: list[list[Found]] = [[] for _ in range(n)]
        heaps: list[list] = [[] for _ in range(n)]
        tops = -np.log(-np.log(_hash01(self.keys, np.array([1 << 40]))))
        own = [slice(low, high) for low, high in zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True)]
        best = self._best(0, np.arange(n), [edges[x] for x in own], [logs[x] for x in own], np.zeros(n, np.int64), tops)
        for d, x in enumerate(own):
            self._popped(d, found[d], heaps[d], edges[x], ids[x], logs[x], unit[x], float(tops[d]), best[d], None)
        for s in range(1, self.k):
            self._next(s, found, heaps)
        for d in range(n):
            bound = -heaps[d][0][0] if heaps[d] else -math.inf
            for f in found[d]:
                f.inclusion = -math.expm1(-math.exp(min(f.log - bound, 700.0))) if bound > -math.inf else 1.0
        return found

    def _best(self, s: int, texts: np.ndarray, edges: list[np.ndarray], logs: list[np.ndarray], fresh: np.ndarray, tops: np.ndarray) -> list[list[tuple[float, int]]]:
        """For each text's path, the s-th one, the sets beside its prefixes that may still be popped, and the one above
        which nothing is: (Gumbel variable, edge), from edge `fresh` on. Masses are logs, so that no set
        is lost to underflow; a set is empty if it has no edge. All paths' numbers are made together."""
        need = self.k - s
        before = [np.zeros(len(x) + 1) for x in logs]
        for x, b in zip(logs, before, strict=True):
            np.cumsum(x, out=b[1:])
        start = fresh.tolist()
        many = np.array([len(x) - f for x, f in zip(logs, start, strict=True)], np.int64)
        cut = np.concatenate([[0], np.cumsum(many)])
        log = np.concatenate([x[f:] for x, f in zip(logs, start, strict=True)])
        ahead = np.concatenate([b[f:-1] for b, f in zip(before, start, strict=True)])
        with np.errstate(divide="ignore"):
            location = ahead + np.log(np.maximum(-np.expm1(log), 0))
        certain = np.flatnonzero((log > -1e-9) & (log < 0))  # 1 - p has no digits left
        if len(certain):
            edge = np.concatenate([x[f:] for x, f in zip(edges, start, strict=True)])
            for k in certain.tolist():
                location[k] = ahead[k] + self._others(int(edge[k]))
        place = np.arange(len(log)) - np.repeat(cut[:-1] - fresh, many)
        u = _steps01(np.repeat(self.aside[s][0][texts], many), place.astype(_U64))
        g = -np.logaddexp(-np.repeat(tops, many), -(location - np.log(-np.log(u))))
        out = []
        for low, high, f in zip(cut[:-1].tolist(), cut[1:].tolist(), start, strict=True):
            part = g[low:high]
            few = range(len(part)) if len(part) <= need else np.argpartition(-part, need - 1)[:need].tolist()
            out.append(sorted(((float(part[k]), f + k) for k in few), reverse=True))
        return out

    def _popped(self, d: int, found: list, heap: list, edges: np.ndarray, ids: np.ndarray, log: np.ndarray, unit: np.ndarray, top: float, best: list[tuple[float, int]], rest: tuple | None) -> None:
        """Takes up a path; the best of what else its prefixes lead to becomes sets. rest is what stays of
        the set that the path came from: (place, log mass of its edges, log mass before, excluded)."""
        s = len(found)
        found.append(Found(edges, ids, log, float(np.cumsum(log)[-1]) if len(log) else 0.0, top))
        for g, k in best:
            if g > -math.inf:
                heapq.heappush(heap, (-g, s, k, int(unit[k]), (int(edges[k]),)))
        if rest is not None:
            at, mass, prefix, out = rest
            if mass > -math.inf:
                v = _one01(int(self.aside[s][1][d]), at)
                heapq.heappush(heap, (-gumbel_below(top, prefix + mass, v), s, at, int(unit[at]), out))

    def _next(self, s: int, found: list, heaps: list) -> None:
        """The next path of each text: an edge that the best set doesn't exclude, then a fresh walk."""
        t, chosen, parents, starts, seeds = self.t, [], [], [], []
        for d in range(len(found)):
            if not heaps[d] or len(found[d]) != s:
                continue
            g, parent, at, unit, out = heapq.heappop(heaps[d])
            old = found[d][parent].edges
            first, last = self._edges_of(int(old[at]))
            options = [e for e in range(first, last) if e not in out]
            logs = t.a_log[options]
            q = np.exp(logs - logs.max()).tolist()
            u = _one01(int(self.aside[s][2][d]), at) * sum(q)
            pick, run = options[-1], 0.0
            for e, w in zip(options, q, strict=True):
                run += w
                if u < run:
                    pick = e
                    break
            out = (*out, pick)
            left = _log_sum(logs[np.array(options) != pick])
            low, high = int(self.bounds[d]), int(self.bounds[d + 1])
            parents.append(parent)
            chosen.append((d, -g, old[:at], pick, at, unit, out, left, low + unit))
            starts.append(np.concatenate([[t.a_next[pick]], self.states[low + unit + 1 : high]]))
            seeds.append(self.seed[low + unit : high])
        if not chosen:
            return
        sizes = np.concatenate([[0], np.cumsum([len(x) for x in starts])])
        who, edges = walk(t, np.concatenate(starts), np.concatenate(seeds), s)
        ids, logs = t.a_id[edges], t.a_log[edges]
        cut = np.searchsorted(who, sizes)
        paths = []
        for k, (d, _, prefix, pick, at, unit, _, _, _) in enumerate(chosen):
            own, old = slice(cut[k], cut[k + 1]), found[d][parents[k]]
            path = np.concatenate([prefix, [pick], edges[own]]).astype(np.int64)
            its_ids = np.concatenate([old.ids[:at], [t.a_id[pick]], ids[own]])
            its_logs = np.concatenate([old.logs[:at], [t.a_log[pick]], logs[own]])
            names = np.concatenate([self._units_of(d, prefix), [unit], who[own] - sizes[k] + unit]).astype(np.int64)
            paths.append((path, its_ids, its_logs, names, float(old.logs[:at].sum())))
        which, tops, fresh = np.array([x[0] for x in chosen]), np.array([x[1] for x in chosen]), np.array([x[4] + 1 for x in chosen], np.int64)
        best = self._best(s, which, [x[0] for x in paths], [x[2] for x in paths], fresh, tops)
        for (d, top, _, _, at, _, out, left, _), (path, its_ids, its_logs, names, before), few in zip(chosen, paths, best, strict=True):
            self._popped(d, found[d], heaps[d], path, its_ids, its_logs, names, top, few, (at, left, before, out))

    def _others(self, edge: int) -> float:
        """Log mass of the other edges of an edge's state."""
        first, last = self._edges_of(edge)
        return _log_sum(np.delete(self.t.a_log[first:last], edge - first))

    def _edges_of(self, edge: int) -> tuple[int, int]:
        state = int(np.searchsorted(self.t.a_first, edge, "right")) - 1
        return int(self.t.a_first[state]), int(self.t.a_first[state + 1])

    def _units_of(self, d: int, edges: np.ndarray) -> np.ndarray:
        """The unit of each edge of a prefix: a unit ends where an edge leads to state 0."""
        ends = self.t.a_next[edges] == 0
        return np.concatenate([[0], np.cumsum(ends)[:-1]]) if len(edges) else np.zeros(0, np.int64)


def sample_texts(texts: list[str | None], keys: list[int | None], t: Lattices, p: Sampling) -> Iterator[list[tuple[np.ndarray, Found]]]:
    """For each text its samples as (ids, Found); an empty or null text has one, empty, segmentation."""
    hashed = np.array([xxhash.xxh64_intdigest("" if k is None else str(k)) for k in keys], _U64)
    k = 0
    while k < len(texts):
        names, size, low = [], 0, k
        while k < len(texts) and (size < p.batch_units or not names):
            names.append(units(texts[k] or ""))
            size += len(names[-1])
            k += 1
        search = Search(t, names, hashed[low:k], p)
        found = [[(_ids(t.pieces, f.ids), f) for f in of] for of in search.run()]
        t.forget()
        yield from found


def _ids(pieces: Pieces, ids: np.ndarray) -> np.ndarray:
    """The model's ids: characters without a piece are spelled out."""
    odd = np.flatnonzero(ids >= pieces.size)
    if not len(odd):
        return ids
    out, at = [], 0
    for k in odd.tolist():
        out += [ids[at:k], pieces.spelled(chr(int(ids[k]) - pieces.size))]
        at = k + 1
    return np.concatenate([*out, ids[at:]])


SAMPLE = "sample int, n_pieces long, ids_crc32 long, log_prob double, perturbed double, inclusion double, round_trip boolean"


def sampled_pieces(docs: DataFrame, path: str, p: Sampling = Sampling(), id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False) -> DataFrame:
    """One row for each row of docs and sample: id, sample (0 is drawn first), n_pieces, ids_crc32,
    log_prob, perturbed (falling with sample), inclusion (the chance that a sample of this size
    holds the segmentation, given the threshold) and round_trip (decoding gives the text back).

    A text with fewer segmentations than k gives as many. A null text counts as empty and gives one
    empty segmentation. Rows with equal ids get equal samples of equal texts. Texts that hold the
    space mark itself decode to spaces, as with the model's own library, so round_trip is false.
    """
    import zlib

    kinds = f"`{id_col}` long, {SAMPLE}" + ", ids array<int>" * with_ids

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = per_process(("lattices", path, p.temperature, p.most_edges), lambda: Lattices(Pieces(path, p.temperature), p.most_edges))
        pieces = t.pieces
        for whole in batches:
            for low in range(0, whole.num_rows, 1000):
                batch = whole.slice(low, 1000)
                names, texts, rows = batch.column(0).to_pylist(), batch.column(1).to_pylist(), []
                for name, text, of in zip(names, texts, sample_texts(texts, names, t, p), strict=True):
                    for s, (ids, f) in enumerate(of):
                        row = (name, s, len(ids), zlib.crc32(ids.astype("<u4").tobytes()), f.log, f.perturbed, f.inclusion, pieces.decode(ids) == (text or ""))
                        rows.append((*row, ids.tolist()) if with_ids else row)
                columns = list(zip(*rows, strict=True)) or [[]] * (8 + with_ids)
                types = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.float64(), pa.bool_()] + [pa.list_(pa.int32())] * with_ids
                fields = [id_col, *[x.split(" ")[0] for x in SAMPLE.split(", ")]] + ["ids"] * with_ids
                yield pa.RecordBatch.from_arrays([pa.array(c, kind) for c, kind in zip(columns, types, strict=True)], fields)

    rows = docs.select(long_id(id_col).alias(id_col), F.col(f"`{text_col}`"))
    return in_small_batches(rows).mapInArrow(run, kinds)
