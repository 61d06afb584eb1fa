"""Interactive answers from memory: node rectangles, bundles and members held as arrays on the serving machine.

Spark starts jobs in tenths of a second, a map wants milliseconds. The cache takes the levels from the root down whose
bundles fit ``max_bytes``, and the members if they fit beside them. A view that needs what isn't held is answered by
Spark, whole: no region is ever left out because it isn't in memory."""

from __future__ import annotations

import numpy as np

from mapweave.operators import summarize
from mapweave.operators.cluster import lloyd, renumber
from mapweave.operators.geometry import views_frame
from mapweave.operators.tree import Tree
from mapweave.schemas import BUNDLE_STEP, PARENT_RECT, RECT


class UpperCache:
    """Levels from the root down whose bundles stay within ``max_bytes`` (checked on counts before anything is read), and
    the members if there is room for them after all levels."""

    def __init__(self, tree: Tree, max_bytes: int = 2_000_000_000):
        self.tree, self.height, self.params = tree, tree.height, tree.params
        self.from_spark = 0
        sizes = dict(tree.bundles.groupBy("level").count().collect())
        self.lowest, total = tree.height + 1, 0
        for level in range(tree.height, -1, -1):
            total += sizes.get(level, 0) * tree.width * 16
            if total > max_bytes:
                break
            self.lowest = level
        nodes = tree.nodes.filter(f"level >= {self.lowest}").orderBy("node_id").toPandas()
        bundles = tree.bundles.filter(f"level >= {self.lowest}").select("node_id", "bundle", "up", "lo", "cnt").orderBy("node_id", "bundle").toPandas()
        self.ids, self.levels = nodes["node_id"].to_numpy(), nodes["level"].to_numpy()
        self.rects, self.parents = nodes[RECT].to_numpy(), nodes[PARENT_RECT].to_numpy()
        self.owner, self.number, self.counts = bundles["node_id"].to_numpy(), bundles["bundle"].to_numpy(), bundles["cnt"].to_numpy()
        if len(bundles):
            self.up, self.lo = np.stack(bundles["up"].to_list()), np.stack(bundles["lo"].to_list())
        self.first = np.searchsorted(self.owner, self.ids)
        self.last = np.searchsorted(self.owner, self.ids, side="right")
        self.values = None
        if self.lowest == 0 and total + tree.n * (tree.width * 8 + 32) <= max_bytes and tree.params.paa is None:
            rows = tree.members.select("leaf_id", "series_id", "x", "y", "values").orderBy("leaf_id", "series_id").toPandas()
            self.leaf, self.series = rows["leaf_id"].to_numpy(), rows["series_id"].to_numpy()
            self.places, self.values = rows[["x", "y"]].to_numpy(), np.stack(rows["values"].to_list())

    @staticmethod
    def _held(view, r: np.ndarray) -> np.ndarray:
        return (r[:, 0] >= view[0]) & (r[:, 1] >= view[1]) & (r[:, 2] <= view[2]) & (r[:, 3] <= view[3])

    def emitted(self, view) -> np.ndarray:
        """Rows of the nodes that the walk hands on."""
        return np.flatnonzero(self._held(view, self.rects) & (self.levels < self.height) & ~self._held(view, self.parents))

    def cut(self, view) -> np.ndarray:
        """Rows of the lowest nodes in memory that the view overlaps and does not hold (a lone leaf: that it overlaps)."""
        r = self.rects
        over = (r[:, 0] <= view[2]) & (r[:, 2] >= view[0]) & (r[:, 1] <= view[3]) & (r[:, 3] >= view[1])
        return np.flatnonzero(over & (self.levels == self.lowest) & (~self._held(view, r) | (self.height == 0)))

    def _refined(self, view, leaves: np.ndarray):
        """Bundles of the series of cut leaves that lie in the view: ids, counts, up, lo, rectangle."""
        for leaf in leaves:
            own = slice(*np.searchsorted(self.leaf, [self.ids[leaf], self.ids[leaf] + 1]))
            xy = self.places[own]
            inside = (xy[:, 0] >= view[0]) & (xy[:, 0] <= view[2]) & (xy[:, 1] >= view[1]) & (xy[:, 1] <= view[3])
            if not inside.any():
                continue
            values, ids, xy = self.values[own][inside], self.series[own][inside], xy[inside]
            points = values if self.params.band_distance == "mid" else np.concatenate([values, values], axis=1)
            labels = renumber(lloyd(points, ids, self.params.k0, self.params.rounds), ids, np.ones(len(ids)), "member")
            rect = (xy[:, 0].min(), xy[:, 1].min(), xy[:, 0].max(), xy[:, 1].max())
            for b in range(int(labels.max()) + 1):
                mine = labels == b
                yield int(self.ids[leaf]) * BUNDLE_STEP + b, int(mine.sum()), values[mine].max(axis=0), values[mine].min(axis=0), rect

    def summarize(self, view, k: int, rounds: int = 20, leaf_policy: str = "drop") -> list[dict]:
        """At most k bundles: up, lo, support, and regions as (rectangle, count)."""
        if leaf_policy not in ("drop", "refine"):
            raise ValueError(f"no such leaf policy here: {leaf_policy}")
        cut = self.cut(view) if len(self.ids) else None
        if cut is None or len(cut) and (self.lowest > 0 or leaf_policy == "refine" and self.values is None):
            return self._ask(view, k, rounds, leaf_policy)
        nodes = self.emitted(view)
        rows = np.concatenate([np.arange(self.first[n], self.last[n]) for n in nodes]) if len(nodes) else np.zeros(0, np.int64)
        fine = list(self._refined(view, cut)) if leaf_policy == "refine" else []
        if not len(rows) and not fine:
            return []
        boxes = [tuple(self.rects[n]) for n in np.repeat(nodes, self.last[nodes] - self.first[nodes])] + [f[4] for f in fine]
        up, lo, counts = self.up[rows], self.lo[rows], self.counts[rows]
        ids = self.owner[rows] * BUNDLE_STEP + self.number[rows]
        if fine:
            up, lo = np.concatenate([up, [f[2] for f in fine]]), np.concatenate([lo, [f[3] for f in fine]])
            ids, counts = np.concatenate([ids, [f[0] for f in fine]]), np.concatenate([counts, [f[1] for f in fine]])
        labels = renumber(lloyd((up + lo) / 2, ids, k, rounds), ids, counts, "support")
        out = []
        for label in range(int(labels.max()) + 1):
            own = np.flatnonzero(labels == label)
            regions: dict[tuple, int] = {}
            for row in own:
                regions[boxes[row]] = regions.get(boxes[row], 0) + int(counts[row])
            out.append({"bundle": label, "up": up[own].max(axis=0), "lo": lo[own].min(axis=0), "support": int(counts[own].sum()), "regions": sorted(regions.items())})
        return out

    def _ask(self, view, k: int, rounds: int, leaf_policy: str) -> list[dict]:
        self.from_spark += 1
        s = summarize.summarize(self.tree, views_frame(self.tree.nodes.sparkSession, [view]), k, rounds, leaf_policy=leaf_policy)
        regions: dict[int, list] = {}
        for r in s.regions.collect():  # the rectangles of one map
            regions.setdefault(r["bundle"], []).append((tuple(r[c] for c in RECT), r["cnt"]))
        return [{"bundle": r["bundle"], "up": np.array(r["up"]), "lo": np.array(r["lo"]), "support": r["support"], "regions": sorted(regions[r["bundle"]])} for r in s.bundles.orderBy("bundle").collect()]
