"""Order-faithful searches, for small indexes, exact traces and counters.

Queries are dealt to tasks; each task walks an index that is broadcast. The index is
broadcast only below a byte limit that is checked first. `reach` takes larger collections
apart: no walk leaves a weak component, so each is searched by a task of its own, in the
same order; components beyond the limit go to the set-at-a-time engine.

The index is a few flat arrays of node and path numbers. A search that cannot reach its
target takes every node that its source reaches, in whatever order, so its counters are
sums over that set; the set is found by whole levels and shared by the sources of one
strong component. The other searches are walked step by step.
"""

from __future__ import annotations

from array import array
from bisect import bisect_left
from collections.abc import Iterator
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..components import node_components, staged

MAX_BROADCAST_BYTES = 256 << 20
#: What a step of a snapshot counts for.
STEP_BYTES = 64
PAGE = 4096
#: Modelled bytes of an entry of each list, and of a list's key.
ENTRY_BYTES, KEY_BYTES = {"adjacency": 8, "posting": 12, "path": 8, "link": 24}, 8
METHODS = ("suffix", "posting", "link", "edge_dfs")
#: Share of the nodes that are unmarked, times the mean number of neighbours, from which on
#: a search over transitions passes what changes nothing.
FEW = 0.15
#: Lists beyond this length are read as a whole.
WIDE = 64
#: Sets of reached nodes that a task remembers; results do not depend on it.
SETS = 256
#: Bytes of marks and stacks of the searches that a task runs side by side.
ROW_BYTES = 96 << 20
#: Transitions that they look at in one turn (those of one node at least).
TURN = 1 << 20


def _ints(x: np.ndarray) -> array:
    return array("i", np.ascontiguousarray(x, np.int32).tobytes())


def _offsets(keys: np.ndarray, n: int) -> np.ndarray:
    """Where the entries of each key begin in a list sorted by key."""
    return np.concatenate(([0], np.cumsum(np.bincount(keys, minlength=n))))


def _levels(source: int, start: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """The nodes that `source` reaches in an adjacency of flat arrays, as marks."""
    seen = np.zeros(len(start) - 1, bool)
    seen[source] = True
    now = np.array([source])
    while len(now):
        n = start[now + 1] - start[now]
        first = np.cumsum(n) - n
        after = ends[np.repeat(start[now] - first, n) + np.arange(n.sum())]
        now = np.unique(after[~seen[after]])
        seen[now] = True
    return seen


class Snapshot:
    """A collection in memory: path bodies, posting lists and neighbours by number. Nodes
    are numbered in their order, paths in the order of their ids."""

    def __init__(self, path_ids: np.ndarray, pos: np.ndarray, nodes: pa.Array):
        coded = nodes.dictionary_encode()
        order = pc.sort_indices(coded.dictionary).to_numpy()
        self.names = coded.dictionary.take(pa.array(order))
        rank = np.empty(len(order), np.int32)
        rank[order] = np.arange(len(order), dtype=np.int32)
        code, n = rank[coded.indices.to_numpy()], len(order)
        ids, path = np.unique(path_ids, return_inverse=True)
        at = np.lexsort((pos, path))
        path, code = path[at].astype(np.int32), code[at]
        start = _offsets(path, len(ids))
        self.path_ids, self.start, self.body = ids, _ints(start), _ints(code)
        place = np.arange(len(code)) - start[path] + 1
        by_node = np.argsort(code, kind="stable")
        self.post_start, self.post_path, self.post_pos = _ints(_offsets(code, n)), _ints(path[by_node]), _ints(place[by_node])
        inner = np.flatnonzero(path[1:] == path[:-1])
        edges = np.unique(code[inner].astype(np.int64) * max(1, n) + code[inner + 1])
        self.nbr_start, self.nbr = _ints(_offsets(edges // max(1, n), n)), _ints(edges % max(1, n))

    @classmethod
    def of(cls, paths: dict[int, list]) -> Snapshot:
        rows = [(p, i, v) for p, nodes in paths.items() for i, v in enumerate(nodes, 1)]
        p, i, v = zip(*rows, strict=True) if rows else ((), (), ())
        return cls(np.array(p, np.int64), np.array(i, np.int64), pa.array(v) if rows else pa.array([], pa.int64()))

    def __getstate__(self) -> dict:
        stored = ("names", "path_ids", "start", "body", "post_start", "post_path", "post_pos", "nbr_start", "nbr")
        return {k: self.__dict__[k] for k in stored}

    def code(self, name) -> int | None:
        """Number of a node; none if it is not stored."""
        if name is None:
            return None
        i = bisect_left(range(len(self.names)), name, key=lambda i: self.names[i].as_py())
        return i if i < len(self.names) and self.names[i].as_py() == name else None

    def decode(self, codes: list[int]) -> list:
        return self.names.take(pa.array(codes, pa.int32())).to_pylist()

    @cached_property
    def link_entries(self) -> array:
        """Link entries of each path, counted without listing them: for all nodes but its
        first, the other paths on which the node is not last."""
        body, start = np.frombuffer(self.body, np.int32), np.frombuffer(self.start, np.int32)
        last, size = start[1:] - 1, np.diff(start)
        inner = np.ones(len(body), np.int64)
        inner[last] = 0
        onward = np.bincount(body, inner, len(self.names)).astype(np.int64)
        per = onward[body] - inner
        per[start[:-1]] = 0
        return array("q", np.add.reduceat(per, start[:-1]).tobytes()) if len(size) else array("q")

    @cached_property
    def _sets(self) -> tuple[np.ndarray, list]:
        return np.full(len(self.names), -1, np.int32), []

    @cached_property
    def onward(self) -> tuple[array, array, array, array]:
        """The postings that are not last on their path, by node: where each node's begin, the
        next node of each, and its place in the last part: the bodies, with the number of
        nodes behind each."""
        start, body, posts, on, pos = (np.frombuffer(x, np.int32) for x in (self.start, self.body, self.post_start, self.post_path, self.post_pos))
        at = start[on] + pos
        goes = at < start[on + 1]
        first = np.concatenate(([0], np.cumsum(goes)))[posts]
        return _ints(first), _ints(body[at[goes]]), _ints((at + on)[goes]), _ints(np.insert(body, start[1:], len(self.names)))

    @cached_property
    def back(self) -> tuple[np.ndarray, np.ndarray]:
        start, ends = np.frombuffer(self.nbr_start, np.int32), np.frombuffer(self.nbr, np.int32)
        sources = np.repeat(np.arange(len(start) - 1, dtype=np.int32), np.diff(start))
        return _offsets(ends, len(start) - 1), sources[np.argsort(ends, kind="stable")]

    def reached(self, s: int) -> tuple[np.ndarray, dict]:
        """The marks of all nodes that s reaches, itself included, and sums over them."""
        of, sets = self._sets
        if of[s] >= 0:
            return sets[of[s]]
        marks = _levels(s, np.frombuffer(self.nbr_start, np.int32), np.frombuffer(self.nbr, np.int32))
        got = (marks, {})
        same = marks & _levels(s, *self.back)
        if same.sum() > 1:
            if len(sets) >= SETS:
                of[:] = -1
                sets.clear()
            of[same] = len(sets)
            sets.append(got)
        return got

    def weights(self, page: int) -> dict[str, np.ndarray]:
        """What reading each node's lists costs, in entries and pages."""
        if self.__dict__.get("_weights_of", (0,))[0] != page:
            pages = lambda n, kind: -(-(n * ENTRY_BYTES[kind] + KEY_BYTES) // page)
            posts, length = np.frombuffer(self.post_start, np.int32), np.diff(np.frombuffer(self.start, np.int32)).astype(np.int64)
            links = np.frombuffer(self.link_entries, np.int64)
            own, around = np.diff(posts).astype(np.int64), np.diff(np.frombuffer(self.nbr_start, np.int32)).astype(np.int64)
            on = np.frombuffer(self.post_path, np.int32)
            total = lambda per: np.diff(np.concatenate(([0], np.cumsum(per[on])))[posts])
            self._weights_of = page, {
                "nodes": np.ones(len(own), np.int64), "posting": own, "posting_pages": pages(own, "posting"), "adjacency": around, "adjacency_pages": pages(around, "adjacency"),
                "path": total(length), "path_pages": total(pages(length, "path")), "link": total(links), "link_pages": total(pages(links, "link")),
                "path_of": length, "path_pages_of": pages(length, "path"), "link_of": links, "link_pages_of": pages(links, "link"),
            }
        return self._weights_of[1]

    def exhausted(self, s: int, t: int, method: str, page: int) -> Answer | None:
        """The outcome of a search that does not reach t; none if t can be reached."""
        marks, sums = self.reached(s)
        if marks[t]:
            return None
        w = self.weights(page)
        if page not in sums:
            sums[page] = {k: int(v[marks].sum()) for k, v in w.items() if not k.endswith("_of")}
        x, cost = sums[page], Cost(page, False)
        n, lists = x["nodes"], x["posting"]  # nodes, and paths through them
        if method == "edge_dfs":
            cost.lists, cost.entries, cost.pages = n, x["adjacency"], x["adjacency_pages"]
            return Answer(None, n, n, cost)
        # lists of a node, of the target, of a path's links
        own, of_t, links = {"suffix": (1, 0, 0), "posting": (2, n, 0), "link": (1, lists, 1)}[method]
        cost.lists = own * n + of_t + lists + links * lists
        cost.entries = own * lists + of_t * int(w["posting"][t]) + x["path"] + links * x["link"]
        cost.pages = own * x["posting_pages"] + of_t * int(w["posting_pages"][t]) + x["path_pages"] + links * x["link_pages"]
        if method == "link":  # the test before the search
            cost.lists += 2
            cost.entries += int(w["posting"][s] + w["posting"][t])
            cost.pages += int(w["posting_pages"][s] + w["posting_pages"][t])
        return Answer(None, n, n, cost)


class Cost:
    """What a search reads: lists, entries and pages."""

    def __init__(self, page: int, cache: bool):
        self.page, self.cached = page, set() if cache else None
        self.lists = self.entries = self.pages = 0

    def read(self, kind: str, key: object, entries: int) -> None:
        self.lists += 1
        self.entries += entries
        if self.cached is not None:
            if (kind, key) in self.cached:
                return
            self.cached.add((kind, key))
        self.pages += -(-(entries * ENTRY_BYTES[kind] + KEY_BYTES) // self.page)


def without_loops(walk: list) -> list:
    out: list = []
    place: dict = {}
    for v in walk:
        if v in place:
            for w in out[place[v] + 1 :]:
                del place[w]
            del out[place[v] + 1 :]
        else:
            place[v] = len(out)
            out.append(v)
    return out


@dataclass
class Answer:
    walk: list | None
    popped: int = 0
    enqueued: int = 0
    cost: Cost | None = None


class _Links:
    """For one target: the first link entry of a path behind a place that leads to a path of
    the target, before it. Entries are taken by destination, then by position."""

    def __init__(self, snap: Snapshot, ends: dict[int, int]):
        self.snap = snap
        # for each node that stands before the target: its first two such paths, and its place there
        self.before: dict[int, list[tuple[int, int]]] = {}
        for q in sorted(ends):
            a = snap.start[q]
            for b, v in enumerate(snap.body[a : a + ends[q] - 1], 1):
                known = self.before.setdefault(v, [])
                if len(known) < 2:
                    known.append((q, b))
        # for each path the last place of a node with such a path other than itself
        self.last = np.zeros(len(snap.path_ids), np.int32)
        posts, on, at = (np.frombuffer(x, np.int32) for x in (snap.post_start, snap.post_path, snap.post_pos))
        for v, known in self.before.items():
            own, place = on[posts[v] : posts[v + 1]], at[posts[v] : posts[v + 1]]
            if len(known) < 2:
                other = own != known[0][0]
                own, place = own[other], place[other]
            self.last[own] = np.maximum(self.last[own], place)

    def first(self, p: int, i: int) -> tuple[int, int, int]:
        """(path, place of the link in p, place in the path), if `last` is beyond i."""
        a = self.snap.start[p]
        found = []
        for at, v in enumerate(self.snap.body[a + i : a + int(self.last[p])], i + 1):
            found += [(q, at, b) for q, b in self.before.get(v, ()) if q != p][:1]
        return min(found)


def _edge_search(snap: Snapshot, source: int, target: int, page: int) -> Answer:
    """The search over transitions, for a target that can be reached.

    Once few nodes are unmarked, most pops change nothing. Only those of nodes with an
    unmarked neighbour, and the target's, are then taken one by one; the stretches of the
    stack between them are counted as wholes.
    """
    start, nbr = snap.nbr_start, snap.nbr
    reach, _ = snap.reached(source)
    size = int(reach.sum())
    few = size - 1 - int(size * FEW / max(1.0, len(nbr) / max(1, len(snap.names))))
    marked = bytearray(len(snap.names))
    marked[source] = 1
    came, order, passed = {source: None}, [], []

    def take(stack: list[int], upto: int) -> list[int] | None:
        """Pops until the target is found (none), more than `upto` nodes are marked, or all are popped."""
        while stack:
            n = stack.pop()
            order.append(n)
            if n == target:
                return None
            new = [v for v in nbr[start[n] : start[n + 1]] if not marked[v]]
            if new:
                stack += new
                for v in new:
                    marked[v] = 1
                    came[v] = n
                if len(came) > upto:
                    break
        return stack

    rest = take([source], few)
    if rest is not None:
        base = np.array(rest, np.int64)
        back_start, back = snap.back
        useful = np.zeros(len(snap.names), bool)
        useful[target] = True
        for u in np.flatnonzero(reach & (np.frombuffer(marked, np.uint8) == 0)):
            useful[back[back_start[u] : back_start[u + 1]]] = True
        top = len(base)
        for at in np.flatnonzero(useful[base])[::-1].tolist():
            passed.append(base[at + 1 : top])
            top = at
            if take([int(base[at])], size) is None:
                break
    popped = np.concatenate([np.array(order, np.int64), *passed])
    w, cost = snap.weights(page), Cost(page, False)
    cost.lists = len(popped) - 1  # the target's neighbours are not read
    cost.entries = int(w["adjacency"][popped].sum() - w["adjacency"][target])
    cost.pages = int(w["adjacency_pages"][popped].sum() - w["adjacency_pages"][target])
    walk = [target]
    while (v := came[walk[-1]]) is not None:
        walk.append(v)
    return Answer(snap.decode(walk[::-1]), len(popped), len(came), cost)


def _edge_counts(snap: Snapshot, pairs: list[tuple[int, int]], page: int) -> list[Answer]:
    """The searches over transitions without their walks, for targets that can be reached.

    Many searches go on side by side, each with a row of marks and a stack of its own: a
    turn pops one node of each. A search that leaves few transitions into unmarked nodes
    is ended by `_edge_rest`, and the next one takes its row.
    """
    n, w = len(snap.names), snap.weights(page)
    start, nbr, incoming = np.frombuffer(snap.nbr_start, np.int32).astype(np.int64), np.frombuffer(snap.nbr, np.int32), np.diff(snap.back[0])
    degree = np.diff(start)
    rows = max(1, min(len(pairs), ROW_BYTES // (5 * n)))
    free, stacks = np.empty((rows, n), bool), np.empty((rows, n), np.int32)
    free_at, stack_at = free.reshape(-1), stacks.reshape(-1)
    out: list[Answer | None] = [None] * len(pairs)
    asked, base = np.arange(rows), np.arange(rows) * n
    height, goal, left = (np.empty(rows, np.int64) for _ in range(3))
    later, enough = rows, int(FEW * n)

    def begin(i: int) -> None:
        s, goal[i] = pairs[asked[i]]
        at = base[i]
        free_at[at : at + n] = True
        free_at[at + s], stack_at[at] = False, s
        height[i] = 1
        marks, sums = snap.reached(s)
        if "incoming" not in sums:
            sums["incoming"] = int(incoming[marks].sum())
        left[i] = sums["incoming"] - incoming[s]

    def end(i: int, marked: np.ndarray, rest: np.ndarray) -> None:
        """`rest`: what is still on the stack when the target is popped."""
        t, cost = goal[i], Cost(page, False)
        n_marked = int(marked.sum())
        popped = n_marked - len(rest)
        cost.lists = popped - 1  # the target's neighbours are not read
        cost.entries, cost.pages = (int(w[k][marked].sum() - w[k][rest].sum() - w[k][t]) for k in ("adjacency", "adjacency_pages"))
        out[asked[i]] = Answer([], popped, n_marked, cost)

    def replace(ended: np.ndarray) -> np.ndarray:
        """The next searches take the rows of those that ended; rows that stay empty go."""
        nonlocal later
        keep = np.ones(len(base), bool)
        for i in np.flatnonzero(ended).tolist():
            keep[i] = later < len(pairs)
            if keep[i]:
                asked[i] = later
                later += 1
                begin(i)
        return keep

    for i in range(rows):
        begin(i)
    while len(base):
        height -= 1
        v = stack_at[base + height]
        if (hit := v == goal).any():
            for i in np.flatnonzero(hit).tolist():
                at = base[i]
                end(i, ~free_at[at : at + n], stack_at[at : at + height[i]])
            keep = replace(hit)
            asked, base, height, goal, left = (x[keep] for x in (asked, base, height, goal, left))
            if not len(base):
                break
            height[hit[keep]] -= 1
            v = stack_at[base + height]
        size = degree[v]
        upto, now = size.cumsum(), len(base)
        if upto[-1] > TURN:  # the other rows wait
            now = max(1, int(upto.searchsorted(TURN, "right")))
            height[now:] += 1
            v, size, upto = v[:now], size[:now], upto[:now]
        at = (start[v] - upto + size).repeat(size)
        at += np.arange(len(at))
        u = nbr.take(at)
        at = base[:now].repeat(size)
        at += u
        new = free_at.take(at).nonzero()[0]
        at, u = at[new], u[new]
        free_at[at] = False
        ends = new.searchsorted(upto)
        more = ends.copy()
        more[1:] -= ends[:-1]
        stack_at[(base[:now] + height[:now] - ends + more).repeat(more) + np.arange(len(u))] = u
        height[:now] += more
        gone = np.zeros(len(u) + 1, np.int64)
        incoming[u].cumsum(out=gone[1:])
        gone = gone[ends]
        left[:now] -= gone
        left[1:now] += gone[:-1]
        if (few := left <= enough).any():
            for i in np.flatnonzero(few).tolist():
                at = base[i]
                marked = ~free_at[at : at + n]
                end(i, marked, _edge_rest(snap, pairs[asked[i]], marked, stack_at[at : at + height[i]]))
            keep = replace(few)
            asked, base, height, goal, left = (x[keep] for x in (asked, base, height, goal, left))
    return out


def _edge_rest(snap: Snapshot, pair: tuple[int, int], marked: np.ndarray, base: np.ndarray) -> np.ndarray:
    """Goes on with a search that left few transitions into unmarked nodes; adds to `marked` and
    returns the stack behind the target. Only nodes with such a transition, and the target, are
    taken one by one."""
    source, target = pair
    back_start, back = snap.back
    left = np.flatnonzero(snap.reached(source)[0] & ~marked)
    size = back_start[left + 1] - back_start[left]
    u = back[np.repeat(back_start[left] - np.cumsum(size) + size, size) + np.arange(size.sum())]
    by = np.argsort(u, kind="stable")
    nodes, first = np.unique(u[by], return_index=True)
    after, ends = np.repeat(left, size)[by].tolist(), [*first.tolist(), len(u)]
    number = dict(zip(nodes.tolist(), range(len(nodes)), strict=True))
    useful = np.zeros(len(marked), bool)
    useful[nodes] = useful[target] = True
    is_free, places = set(left.tolist()), np.flatnonzero(useful[base])[::-1]
    for at, v in zip(places.tolist(), base[places].tolist(), strict=True):
        stack = [v]
        while stack:
            v = stack.pop()
            if v == target:
                marked[left] = True
                marked[list(is_free)] = False
                return np.concatenate([base[:at], np.array(stack, base.dtype)])
            if (k := number.get(v)) is not None:
                for u in after[ends[k] : ends[k + 1]]:
                    if u in is_free:
                        is_free.remove(u)
                        stack.append(u)
    raise AssertionError("the target can be reached")


def _back_to(source: int, v: int, came: array) -> list[int]:
    walk = [v]
    while v != source:
        walk.append(v := came[v])
    return walk[::-1]


def _tail_search(snap: Snapshot, source: int, target: int, method: str, page: int, walks: bool) -> Answer:
    """`suffix` and `posting`, for a target that can be reached. `posting` ends at the first
    popped node that stands before the target on a path, `suffix` at the target."""
    n, first, after, place, body = len(snap.names), *snap.onward
    start, posts, post_path, post_pos = snap.start, snap.post_start, snap.post_path, snap.post_pos
    own = slice(posts[target], posts[target + 1])
    ends = np.zeros(n, bool)
    if method == "suffix":
        ends[target] = True
    else:
        size = np.frombuffer(post_pos, np.int32)[own] - 1
        begin = np.frombuffer(start, np.int32)[np.frombuffer(post_path, np.int32)[own]]
        before = np.repeat(begin - np.cumsum(size) + size, size) + np.arange(size.sum())
        ends[np.frombuffer(snap.body, np.int32)[before]] = True
    ends = ends.tobytes()
    came, marked = array("i", bytes(4 * n)), bytearray(n + 1)
    marked[source] = marked[n] = 1  # the number n stands behind each path
    marks, flat_after = np.frombuffer(marked, np.uint8), np.frombuffer(after, np.int32)
    stack, order = [source], []
    push = stack.append
    while not ends[v := stack.pop()]:
        order.append(v)
        a, b = first[v], first[v + 1]
        if b - a > WIDE:
            ahead = flat_after[a:b]
            new = np.flatnonzero(marks[ahead] == 0)
            # of all that go on to one node, the first will mark it
            found = np.sort(new[np.unique(ahead[new], return_index=True)[1]]) + a
        else:
            found = [k for k, u in enumerate(after[a:b], a) if not marked[u]]
        for k in found:
            i, by = place[k], v
            if walks:
                while not marked[u := body[i]]:
                    came[u] = by
                    marked[u] = 1
                    push(u)
                    by = u
                    i += 1
            else:
                while not marked[u := body[i]]:
                    marked[u] = 1
                    push(u)
                    i += 1
    w, on, cost = snap.weights(page), np.array(order, np.int64), Cost(page, False)
    lists = int(w["posting"][on].sum())
    cost.lists, cost.entries, cost.pages = len(on) + lists, lists + int(w["path"][on].sum()), int((w["posting_pages"] + w["path_pages"])[on].sum())
    walk = _back_to(source, v, came) if walks else []
    if method == "posting":  # each node's list is read with the target's, and again for its paths
        cost.lists += 2 * len(on) + 2
        cost.entries += lists + int(w["posting"][v]) + (len(on) + 1) * int(w["posting"][target])
        cost.pages += int(w["posting_pages"][on].sum() + w["posting_pages"][v]) + (len(on) + 1) * int(w["posting_pages"][target])
        if walks:
            to = dict(zip(post_path[own], post_pos[own], strict=True))
            p, i = next((post_path[k], post_pos[k]) for k in range(posts[v], posts[v + 1]) if to.get(post_path[k], 0) > post_pos[k])
            walk = without_loops(walk + snap.body[start[p] + i : start[p] + to[p]].tolist())
    return Answer(snap.decode(walk), len(on) + 1, marked.count(1) - 1, cost)


def run_one(snap: Snapshot, s, t, method: str, page: int = PAGE, cache: bool = False, trace: list | None = None, walks: bool = True) -> Answer:
    """One query. Visited nodes are marked when they are pushed; a path's tail is taken
    until the first marked node. `trace` gets the stack after each pop. Without `walks`
    a walk that was found may be left empty."""
    cost = Cost(page, cache)
    source, target = snap.code(s), snap.code(t)
    if source is None or target is None:
        return Answer(None, cost=cost)
    if source == target:
        return Answer([s], 0, 1, cost)
    if not cache and trace is None:
        if out := snap.exhausted(source, target, method, page):
            return out
        if method == "edge_dfs":
            return _edge_search(snap, source, target, page)
        if method != "link":
            return _tail_search(snap, source, target, method, page, walks)
    start, body, posts, post_path, post_pos = snap.start, snap.body, snap.post_start, snap.post_path, snap.post_pos
    ends = dict(zip(post_path[posts[target] : posts[target + 1]], post_pos[posts[target] : posts[target + 1]], strict=True))

    flat_path, flat_pos, flat_start, flat_body = (np.frombuffer(x, np.int32) for x in (post_path, post_pos, start, body))
    place_of_t = np.zeros(len(snap.path_ids), np.int32) if method in ("posting", "link") else None
    if place_of_t is not None:
        place_of_t[flat_path[posts[target] : posts[target + 1]]] = flat_pos[posts[target] : posts[target + 1]]

    def posting(v: int) -> tuple[int, int]:
        a, b = posts[v], posts[v + 1]
        cost.read("posting", v, b - a)
        return a, b

    def beyond(places: np.ndarray, a: int, b: int) -> int | None:
        """The first of the entries from a to b whose path has its mark behind the entry's place."""
        if b - a <= WIDE:
            return next((k for k in range(a, b) if places[post_path[k]] > post_pos[k]), None)
        ahead = places[flat_path[a:b]] > flat_pos[a:b]
        k = int(ahead.argmax())
        return a + k if ahead[k] else None

    def common_path(a: int, b: int) -> tuple[int, int, int] | None:
        """The first path with the node's position before the target's."""
        cost.read("posting", target, len(ends))
        k = beyond(place_of_t, a, b)
        return None if k is None else (post_path[k], post_pos[k], ends[post_path[k]])

    def stretch(p: int, i: int, j: int) -> list[int]:
        """The nodes of path p behind place i up to place j."""
        return body[start[p] + i : start[p] + j].tolist()

    if method == "link" and (hit := common_path(*posting(source))):
        p, i, j = hit
        return Answer(snap.decode(stretch(p, i - 1, j)), 0, 0, cost)
    links = _Links(snap, ends) if method == "link" else None
    before_t = {v for q, j in ends.items() for v in body[start[q] : start[q] + j - 1]} if method == "posting" else ()
    all_read: list[int] = []  # nodes whose lists are read whole; their cost is added at the end
    stack, came, popped = [source], {source: None}, 0
    marked = bytearray(len(snap.names))
    marked[source] = 1
    marks = np.frombuffer(marked, np.uint8)

    def walk_to(v: int | None) -> list[int]:
        back = []
        while v is not None:
            back.append(v)
            v = came[v]
        return back[::-1]

    def seen_lists(n: int) -> None:
        if cache:
            posting(n)
            cost.read("posting", target, len(ends))
        else:
            all_read.append(n)

    def add_up() -> None:
        w, on = snap.weights(page), np.array(all_read, np.int64)
        own = int(w["posting"][on].sum())
        cost.lists += 3 * len(on) + own
        cost.entries += 2 * own + len(on) * len(ends) + int(w["path"][on].sum())
        cost.pages += 2 * int(w["posting_pages"][on].sum()) + len(on) * int(w["posting_pages"][target]) + int(w["path_pages"][on].sum())

    def read(a: int, b: int) -> None:
        """The lists that are read for the entries from a to b of a node: of each its path and,
        for links, the path's links and the target's postings."""
        if b - a > WIDE and not cache:
            w, on = snap.weights(page), flat_path[a:b]
            for kind in ("path", "link")[: 1 + bool(links)]:
                cost.lists += b - a
                cost.entries += int(w[f"{kind}_of"][on].sum())
                cost.pages += int(w[f"{kind}_pages_of"][on].sum())
            if links:
                cost.lists += b - a
                cost.entries += (b - a) * len(ends)
                cost.pages += (b - a) * int(w["posting_pages"][target])
            return
        for p in post_path[a:b]:
            if links:
                cost.read("link", p, snap.link_entries[p])
                cost.read("posting", target, len(ends))
            cost.read("path", p, start[p + 1] - start[p])

    def open_entries(a: int, b: int):
        """Those of the entries from a to b with an unmarked node behind them: of all that go on
        to one node, the first will mark it."""
        if b - a <= WIDE:
            return [k for k in range(a, b) if (i := start[p := post_path[k]] + post_pos[k]) < start[p + 1] and not marked[body[i]]]
        at = flat_start[flat_path[a:b]] + flat_pos[a:b]
        k = np.flatnonzero(at < flat_start[flat_path[a:b] + 1])
        after = flat_body[at[k]]
        new = marks[after] == 0
        k = k[new][np.unique(after[new], return_index=True)[1]]
        k.sort()
        return (a + k).tolist()

    while stack:
        n = stack.pop()
        popped += 1
        if method == "posting":
            if n not in before_t:
                seen_lists(n)
            elif hit := common_path(*posting(n)):
                p, i, j = hit
                add_up()
                return Answer(snap.decode(without_loops(walk_to(n) + stretch(p, i, j))), popped, len(came), cost)
        elif method in ("suffix", "edge_dfs") and n == target:
            return Answer(snap.decode(walk_to(n)), popped, len(came), cost)
        if method == "edge_dfs":
            a, b = snap.nbr_start[n], snap.nbr_start[n + 1]
            cost.read("adjacency", n, b - a)
            for v in snap.nbr[a:b]:
                if not marked[v]:
                    stack.append(v)
                    came[v] = n
                    marked[v] = 1
        else:
            a, b = posts[n], posts[n + 1]
            stop = None if not links else beyond(links.last, a, b)
            if method != "posting" or cache:
                posting(n)
                read(a, b if stop is None else stop)
            for k in open_entries(a, b if stop is None else stop):
                before = n
                for v in body[start[post_path[k]] + post_pos[k] : start[post_path[k] + 1]]:
                    if marked[v]:
                        break
                    stack.append(v)
                    came[v] = before
                    marked[v] = 1
                    before = v
            if stop is not None:
                p, i = post_path[stop], post_pos[stop]
                cost.read("link", p, snap.link_entries[p])
                cost.read("posting", target, len(ends))
                q, a, b = links.first(p, i)
                walk = walk_to(n) + stretch(p, i, a) + stretch(q, b, ends[q])
                return Answer(snap.decode(without_loops(walk)), popped, len(came), cost)
        if trace is not None:
            trace.append((snap.decode([n])[0], snap.decode(stack)))
    add_up()
    return Answer(None, popped, len(came), cost)


def run_many(snap: Snapshot, pairs: list[tuple], method: str, page: int = PAGE, cache: bool = False, walks: bool = True) -> list[Answer]:
    """Many queries of one snapshot, as `run_one`."""
    if walks or cache or method != "edge_dfs":
        return [run_one(snap, s, t, method, page, cache, walks=walks) for s, t in pairs]
    out: list[Answer | None] = []
    reached = []
    for s, t in pairs:
        a, b = snap.code(s), snap.code(t)
        out.append(run_one(snap, s, t, method, page) if a is None or b is None or a == b else snap.exhausted(a, b, method, page))
        if out[-1] is None:
            reached.append((a, b))
    counted = iter(_edge_counts(snap, reached, page) if reached else ())
    return [a or next(counted) for a in out]


def snapshot(steps: DataFrame, limit: int = MAX_BROADCAST_BYTES) -> Snapshot:
    """A collection that is proven to fit `limit` bytes; larger ones are refused."""
    n = steps.count()
    if n * STEP_BYTES > limit:
        raise ValueError(f"{n} steps do not fit the sequential engine; use the frontier engine")
    got = steps.select("path_id", "pos", "node").toArrow()
    return Snapshot(got.column(0).to_numpy(), got.column(1).to_numpy(), got.column(2).combine_chunks())


def publish(steps: DataFrame, limit: int = MAX_BROADCAST_BYTES):
    """The snapshot as a broadcast, for several searches of one collection."""
    return steps.sparkSession.sparkContext.broadcast(snapshot(steps, limit))


def search(queries: DataFrame, steps: DataFrame, method: str = "posting", page_bytes: int = PAGE, cache: str = "none", held=None, walks: bool = True) -> DataFrame:
    """(qid, s, t) -> (qid, s, t, reachable, path, hops, status, nodes_visited,
    nodes_enqueued, lists_read, entries_read, pages_read). `held`: what `publish` gave.
    Without `walks` there are no path and hops, and the walks need not be built."""
    if method not in METHODS:
        raise ValueError(f"method is one of {METHODS}")
    spark = queries.sparkSession
    node = steps.schema["node"].dataType.simpleString()
    if held is None and cache == "none" and node == "bigint":
        from .counted import Counted

        return Counted.of(steps).search(queries, method, page_bytes, walks)
    held = held or publish(steps)
    schema = f"qid long, s {node}, t {node}, reachable boolean, path array<{node}>, hops int, status string, nodes_visited long, nodes_enqueued long, lists_read long, entries_read long, pages_read long"

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        snap = held.value
        for frame in frames:
            out, rows = [], list(frame[["qid", "s", "t"]].itertuples(index=False, name=None))
            answers = run_many(snap, [row[1:] for row in rows], method, page_bytes, cache == "per_query", walks)
            for (qid, s, t), a in zip(rows, answers, strict=True):
                known = snap.code(s) is not None and snap.code(t) is not None
                hops = len(a.walk) - 1 if a.walk else None
                out.append((qid, s, t, a.walk is not None, a.walk, hops, "ok" if known else "unknown_node", a.popped, a.enqueued, a.cost.lists, a.cost.entries, a.cost.pages))
            got = pd.DataFrame(out, columns=[c.split()[0] for c in schema.split(", ")])
            got["hops"] = got["hops"].astype("Int32")
            yield got if walks else got.drop(columns=["path", "hops"])

    return queries.select("qid", "s", "t").repartition(spark.sparkContext.defaultParallelism).mapInPandas(run, schema if walks else ", ".join(c for c in schema.split(", ") if c.split()[0] not in ("path", "hops")))


def reach(queries: DataFrame, steps: DataFrame, method: str = "posting", limit: int = MAX_BROADCAST_BYTES) -> DataFrame:
    """(qid, reachable), for collections of any size."""
    if method not in METHODS:
        raise ValueError(f"method is one of {METHODS}")
    n, node = steps.count(), steps.schema["node"].dataType.simpleString()
    if node == "bigint":
        from . import counted

        if n <= counted.MAX_STEPS:
            return counted.Counted.of(steps).search(queries, method).select("qid", "reachable")
    elif n * STEP_BYTES <= limit:
        return search(queries, steps, method, held=publish(steps, limit)).select("qid", "reachable")
    of = staged(node_components(steps), "reach-components")
    end = lambda c: of.select(F.col("node").alias(c), F.col("component").alias(f"of_{c}"))
    placed = staged(queries.join(end("s"), "s", "left").join(end("t"), "t", "left").select("qid", "s", "t", "of_s", "of_t"), "reach-queries")
    within = F.coalesce(F.col("of_s") == F.col("of_t"), F.lit(False))
    asked = placed.filter(within).select("qid", "s", "t", F.col("of_s").alias("component"))
    nodes = of.join(asked.select("component").distinct(), "component", "left_semi")
    parts = staged(steps.select("path_id", "pos", "node", "len").join(nodes, "node"), "reach-steps")
    large = staged(parts.groupBy("component").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") * STEP_BYTES > limit).select("component"), "reach-large")

    def run(pairs: pa.Table, part: pa.Table) -> pa.Table:
        snap = Snapshot(part["path_id"].to_numpy(), part["pos"].to_numpy(), part["node"].combine_chunks())
        found = [run_one(snap, s, t, method).walk is not None for s, t in zip(pairs["s"].to_pylist(), pairs["t"].to_pylist(), strict=True)]
        return pa.table({"qid": pairs["qid"], "reachable": pa.array(found, pa.bool_())})

    small, own = (df.join(large, "component", "left_anti").groupBy("component") for df in (asked, parts))
    out = small.cogroup(own).applyInArrow(run, "qid long, reachable boolean")
    out = out.unionByName(placed.filter(~within).select("qid", F.lit(False).alias("reachable")))
    if large.limit(1).count():
        from . import frontier

        mine = lambda df: df.join(large, "component", "left_semi").drop("component")
        out = out.unionByName(frontier.reach(mine(asked), mine(parts), "link"))
    return out


def all_pairs_totals(snap: Snapshot, method: str) -> tuple[int, int, int]:
    """(reachable, pops, enqueued) summed over all ordered pairs."""
    names = snap.names.to_pylist()
    got = [run_one(snap, s, t, method) for s in names for t in names]
    return sum(a.walk is not None for a in got), sum(a.popped for a in got), sum(a.enqueued for a in got)
