"""Plans of incremental operators: left-deep, right-deep and bushy trees, and their replacement by one
multiway operator.

An operator that has emitted d rows has the depths of its own instance with K = d.  So the depths of a
tree follow from the root down: the root's depth on a child stream is that child's K.  The end of a stream
is noticed only by asking once more; a sentinel row of bound -inf stands for it.

``tree_depths`` computes this on whole inputs in relational form; ``TreeJoin`` is the literal loop for
small instances.
"""

from __future__ import annotations

import heapq
import itertools
from collections import Counter
from collections.abc import Sequence
from types import SimpleNamespace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..operators import corner
from ..operators.baselines import ranked_output
from ..operators.ranked import with_pos
from ..operators.replay import NEVER, Instance, replay
from ..operators.spec import RankJoinSpec
from ..sources.tables import materialise

Tree = int | tuple  # a leaf's input number, or a pair of trees


def left_deep(n: int) -> Tree:
    tree: Tree = 0
    for i in range(1, n):
        tree = (tree, i)
    return tree


def right_deep(n: int) -> Tree:
    tree: Tree = n - 1
    for i in range(n - 2, -1, -1):
        tree = (i, tree)
    return tree


def bushy(n: int, first: int = 0) -> Tree:
    return first if n == 1 else (bushy((n + 1) // 2, first), bushy(n // 2, first + (n + 1) // 2))


def leaves(tree: Tree) -> list[int]:
    return [tree] if isinstance(tree, int) else [x for t in tree for x in leaves(t)]


def flatten_tree(tree: Tree) -> list[int]:
    """Inputs of the one multiway operator that replaces the tree."""
    return leaves(tree)


class _Node:
    """A node of a tree as an instance of two inputs, each a leaf or the whole output of a subtree."""

    def __init__(self, spec: RankJoinSpec, tree: tuple, k: int):
        self.spec, self.k = spec, k
        self.members = [leaves(t) for t in tree]
        self.inputs = [SimpleNamespace(name="_".join(spec.inputs[i].name for i in m)) for m in self.members]
        self.frames = [spec.prepared(t) if isinstance(t, int) else self._output(i) for i, t in enumerate(tree)]

    def _output(self, side: int) -> DataFrame:
        m = self.members[side]
        joined = self.spec.join({i: self.spec.prepared(i).drop(self.spec.bound_column(i)) for i in m})
        return materialise(joined.withColumn(self.bound_column(side), F.expr(self.spec.bound_text(set(m)))), "tree-output")

    def prepared(self, side: int) -> DataFrame:
        return self.frames[side]

    def bound_column(self, side: int) -> str:
        return f"{self.inputs[side].name}__bound"

    def order(self, side: int) -> list[Column]:
        return [F.col(self.bound_column(side)).desc(), *(F.col(f"{x.name}__{c}") for x in (self.spec.inputs[i] for i in self.members[side]) for c in x.ids)]

    def top(self) -> float:
        return self.spec.top()

    def join(self, parts: dict[int, DataFrame]) -> DataFrame:
        left, right = ({self.spec.inputs[i].name for i in m} for m in self.members)
        conds = [F.col(f"{a[0]}__{a[1]}") == F.col(f"{b[0]}__{b[1]}") for a, b in self.spec.on if (a[0] in left and b[0] in right) or (a[0] in right and b[0] in left)]
        for t in self.spec.theta:
            used = {x.name for x in self.spec.inputs if f"{x.name}__" in t}
            if used & left and used & right and used <= left | right:
                conds.append(F.expr(t))
        return parts[0].join(parts[1], conds) if conds else parts[0].crossJoin(parts[1])

    def scored(self, joined: DataFrame) -> DataFrame:
        return joined.withColumn("score", F.expr(self.spec.bound_text({i for m in self.members for i in m})))

    def best(self, joined: DataFrame, k: int | None = None) -> DataFrame:
        return self.scored(joined).select("score").orderBy(F.col("score").desc()).limit(k or self.k)

    def score_at(self, side: int, pos: int) -> float:
        """Bound of the row at a position of a stream."""
        b = self.bound_column(side)
        return with_pos(self.frames[side].select(b), [F.col(b).desc()]).where(F.col("pos") == pos).first()[b]


def tree_depths(spec: RankJoinSpec, tree: Tree, k: int | None = None, pull: str = "adaptive", s: float | None = None) -> dict[int, int]:
    """Rows read from each leaf when the root emits k results, on whole inputs; ``s``: the k-th best score
    of the tree's output where it is known."""
    k = k or spec.k
    if isinstance(tree, int):
        return {tree: min(k, spec.prepared(tree).count())}
    node = _Node(spec, tree, k)
    p = corner.prefixes(node, s)
    rows = list(p.sizes)
    p.sizes = [n + (not isinstance(t, int)) for n, t in zip(rows, tree)]  # the sentinel row
    out: dict[int, int] = {}
    for side, (t, d) in enumerate(zip(tree, corner.corner_depths(node, pull, p=p))):
        if isinstance(t, int):
            out[t] = d
        elif d > rows[side]:  # asked past the end: the child has read all
            out |= {i: spec.prepared(i).count() for i in leaves(t)}
        else:
            out |= tree_depths(spec, t, d, pull, node.score_at(side, d)) if d else dict.fromkeys(leaves(t), 0)
    return out


def tree_topk(spec: RankJoinSpec, tree: tuple, pull: str = "adaptive") -> DataFrame:
    """The K best results (rank, ids, score) by a tree of operators: each child hands up as many of its best
    rows as its parent reads, in ranked order."""

    def handed_up(node: _Node, depths: list[int], kids: tuple) -> dict[int, DataFrame]:
        parts = {}
        for side, d in enumerate(depths):
            if isinstance(kids[side], int):
                parts[side] = node.prepared(side).orderBy(*node.order(side)).limit(d)
            else:
                parts[side] = child_output(kids[side], node, side, d)
        return parts

    def child_output(t: tuple, parent: _Node, side: int, d: int) -> DataFrame:
        node = _Node(spec, t, max(d, 1))
        s = parent.score_at(side, d) if 0 < d <= parent.frames[side].count() else None
        joined = node.join(handed_up(node, _node_depths(node, t, pull, s), t)).drop(*(node.bound_column(i) for i in (0, 1)))
        out = joined.withColumn(parent.bound_column(side), F.expr(spec.bound_text(set(leaves(t)))))
        return materialise(out.orderBy(*parent.order(side)).limit(d), "tree-handed-up")

    root = _Node(spec, tree, spec.k)
    parts = handed_up(root, _node_depths(root, tree, pull, None), tree)
    return ranked_output(spec, spec.best(root.join(parts)))


def _node_depths(node: _Node, tree: tuple, pull: str, s: float | None) -> list[int]:
    """Rows that an operator reads of its two inputs."""
    p = corner.prefixes(node, s)
    p.sizes = [n + (not isinstance(t, int)) for n, t in zip(p.sizes, tree)]  # the sentinel row
    return corner.corner_depths(node, pull, p=p)


class TreeJoin:
    """Combinations of rows as a join sees them: keys and vectors by input number."""

    def __init__(self, inputs: Sequence[list], scorer, valid_partial):
        self.inputs, self.scorer, self.valid = inputs, scorer, valid_partial
        self.dims = [len(r[0][1]) if r else 1 for r in inputs]

    def score(self, vectors: dict[int, tuple]) -> float:
        return self.scorer.value([s for j, d in enumerate(self.dims) for s in vectors.get(j, (1.0,) * d)])

    def output(self, tree: Tree) -> list[dict[int, tuple]]:
        """All results of a subtree, {input: (key, scores, row)}, by falling bound."""
        if isinstance(tree, int):
            rows = [{tree: (k, tuple(v), r)} for r, (k, v) in enumerate(self.inputs[tree])]
        else:
            left, right = (self.output(t) for t in tree)
            rows = [{**a, **b} for a in left for b in right if self.valid({i: x[0] for i, x in {**a, **b}.items()})]
        return sorted(rows, key=lambda d: (-self.score({i: x[1] for i, x in d.items()}), [d[i][2] for i in sorted(d)]))

    def depths(self, tree: Tree, k: int, pull: str, bound: str = "corner") -> dict[int, int]:
        """Rows read from each leaf when the root emits k results."""
        if isinstance(tree, int):
            return {tree: min(k, len(self.inputs[tree]))}
        streams = [self.output(t) for t in tree]
        got = self._binary(streams, [isinstance(t, int) for t in tree], k, pull, bound)
        out: dict[int, int] = {}
        for t, d, rows in zip(tree, got, streams):
            if isinstance(t, int):
                out[t] = d
            elif d > len(rows):  # asked past the end: the child has read all
                out |= {i: len(self.inputs[i]) for i in leaves(t)}
            else:
                out |= self.depths(t, d, pull, bound) if d else {i: 0 for i in leaves(t)}
        return out

    def _binary(self, streams, is_leaf, k, pull, bound) -> list[int]:
        inputs = []
        for rows, leaf in zip(streams, is_leaf):
            data = [(d, (self.score({i: x[1] for i, x in d.items()}),)) for d in rows]
            inputs.append(data if leaf else [*data, (None, (NEVER,))])
        return _pull_streams(self, inputs, k, pull)


def _pull_streams(join: TreeJoin, inputs, k: int, pull: str) -> list[int]:
    """The corner-bound loop over two ordered streams."""
    depth, results = [0, 0], []
    top = join.score({})
    while True:
        last = [NEVER if d >= len(r) else top if not d else r[d - 1][1][0] for d, r in zip(depth, inputs)]
        kth = results[k - 1] if len(results) >= k else NEVER
        if all(d >= len(r) for d, r in zip(depth, inputs)) or (kth >= max(last) and kth > NEVER):
            return depth
        live = [i for i in (0, 1) if depth[i] < len(inputs[i])]
        i = min(live, key=(lambda i: (depth[i], i)) if pull == "round_robin" else (lambda i: (-last[i], depth[i], i)))
        row = inputs[i][depth[i]][0]
        depth[i] += 1
        if row is not None:
            for other, _ in inputs[1 - i][: depth[1 - i]]:
                if other is not None and join.valid({j: x[0] for j, x in {**row, **other}.items()}):
                    results.append(join.score({j: x[1] for j, x in {**row, **other}.items()}))
        results.sort(reverse=True)


def pull_order(join: TreeJoin, tree: Tree, k: int) -> list[int]:
    """Leaves in the order in which a tree of adaptive corner-bound operators pulls them for k results."""
    order: list[int] = []
    top = join.score({})

    def stream(t: Tree):
        if isinstance(t, int):
            for r, (key, v) in enumerate(join.inputs[t]):
                order.append(t)
                yield {t: (key, tuple(v), r)}
            return
        kids, seen, found = [stream(c) for c in t], ([], []), []
        last = [NEVER if isinstance(c, int) and not join.inputs[c] else top for c in t]
        while True:
            while found and -found[0][0] >= max(last):
                yield heapq.heappop(found)[2]
            live = [i for i in (0, 1) if last[i] > NEVER]
            if not live:
                return
            i = min(live, key=lambda i: (-last[i], len(seen[i]), i))
            row = next(kids[i], None)
            if row is None:
                last[i] = NEVER
                continue
            seen[i].append(row)
            ended = isinstance(t[i], int) and len(seen[i]) == len(join.inputs[t[i]])
            last[i] = NEVER if ended else join.score({j: x[1] for j, x in row.items()})
            for other in seen[1 - i]:
                both = {**row, **other}
                if join.valid({j: x[0] for j, x in both.items()}):
                    heapq.heappush(found, (-join.score({j: x[1] for j, x in both.items()}), [both[j][2] for j in sorted(both)], both))

    for _ in itertools.islice(stream(tree), k):
        pass
    return order


def flattened_depths(join: TreeJoin, tree: Tree, k: int) -> list[int]:
    """Depths of the one corner-bound operator that replaces the tree: the tree's pulls, then all inputs in turn."""
    order, sizes = pull_order(join, tree, k), [len(r) for r in join.inputs]
    got = Counter(order)
    while any(got[i] < n for i, n in enumerate(sizes)):
        order.append(min((i for i, n in enumerate(sizes) if got[i] < n), key=lambda i: (got[i], i)))
        got[order[-1]] += 1
    inst = Instance([list(r) for r in join.inputs], join.scorer, k, lambda keys: join.valid(dict(enumerate(keys))))
    return replay(inst, order, "corner")[1]


def multiway_depths(join: TreeJoin, k: int, pull: str, bound: str = "corner") -> list[int]:
    inst = Instance([list(r) for r in join.inputs], join.scorer, k, lambda keys: join.valid(dict(enumerate(keys))))
    return replay(inst, pull, bound)[1]
