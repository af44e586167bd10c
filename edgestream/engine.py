"""Captured windows and requests to mine them: capture and mining are separate."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgestream import connect, vocab
from edgestream.capture import bitmatrix
from edgestream.mine import connected, trees, vertical
from edgestream.mine.counting import minimum
from edgestream.session import counted, save

METHODS = ("m1", "m2", "m3", "m4", "m5")


class Window:
    """A window's edge rows, its vocabulary and its bit matrix.

    ``graphs`` holds the rows as they are written, one for each graph; edge rows are read from it. Vocabulary and
    matrix of a window captured with ``now=False`` are written when they are first asked for.
    """

    def __init__(self, cleaned: DataFrame, vocabulary: DataFrame | None = None, bits: DataFrame | None = None, n_tx: int = 0, graphs: DataFrame | None = None, sizes: DataFrame | None = None, lanes: int | None = None):
        self.cleaned, self.n_tx, self.graphs, self.sizes, self.lanes = cleaned, n_tx, graphs, sizes, lanes
        self._vocabulary, self._bits, self._m = vocabulary, bits, None

    @property
    def vocabulary(self) -> DataFrame:
        if self._vocabulary is None:
            self._vocabulary, self._m = counted(vocab.build(self.cleaned), "vocabulary")
        return self._vocabulary

    @property
    def bits(self) -> DataFrame:
        if self._bits is None:
            names = self.vocabulary
            rows = bitmatrix.build_whole(self.graphs, names, self._m) if self.lanes is None else bitmatrix.build(self.cleaned, names, self.lanes)
            self._bits = save(rows, "bits")
        return self._bits

    @classmethod
    def capture(cls, stream: DataFrame, last: int | None = None, w: int | None = None, lanes: int | None = None, now: bool = True, **cleaning) -> Window:
        """Capture ``stream`` (or its batches ``last - w + 1`` to ``last``) in one pass.

        Without ``lanes`` each batch has one, numbered by the places of its graphs.
        """
        if w is not None:
            stream = stream.where((F.col("batch_id") > last - w) & (F.col("batch_id") <= last))
        graphs = save(vocab.graphs(stream, **cleaning), "graphs")
        sizes = save(bitmatrix.sizes(graphs), "sizes")
        n_tx = sizes.agg(F.sum("columns")).head()[0]
        win = cls(vocab.edges_of(graphs, "batch_id", "tx_id"), None, None, n_tx or 0, graphs, sizes, lanes)
        if now:
            win.bits  # noqa: B018
        return win

    def mine_all(self, method: str, minsup: float, max_edges: int | None = None, **options) -> tuple[DataFrame, dict]:
        """Frequent sets by M1-M4, connected or not; M5 gives connected ones only."""
        least = minimum(minsup, self.n_tx)
        if method == "m5":
            return connected.mine(self.bits, self.vocabulary, least, max_edges, **options)
        mine = {"m1": trees.mine_recursive, "m2": trees.mine_one_tree, "m3": trees.mine_top_down, "m4": vertical.mine}[method]
        return mine(self.bits, least, max_edges, **options)

    def mine(self, method: str, minsup: float, max_edges: int | None = None, rule: str = "strict", **options) -> DataFrame:
        """Frequent connected sets; ``rule='isolated'`` uses the weaker test for M1-M4."""
        found, _ = self.mine_all(method, minsup, max_edges, **options)
        if method == "m5":
            return found
        found = save(found, "found")
        return connect.filter_isolated(found, self.vocabulary) if rule == "isolated" else connect.filter_connected(found, self.vocabulary)

    def mine_disjoint(self, method: str, minsup: float, max_edges: int | None = None) -> DataFrame:
        """Frequent sets that are not connected: candidates for missing links."""
        found, _ = self.mine_all(method, minsup, max_edges)
        return connect.filter_connected(save(found, "found"), self.vocabulary, keep=False)

    def named(self, found: DataFrame) -> DataFrame:
        """``(pattern, size, support)`` with edge names in order."""
        each = found.select("edges", "support", F.explode("edges").alias("edge_id")).join(self.vocabulary.select("edge_id", "edge"), "edge_id")
        names = each.groupBy("edges", "support").agg(F.array_join(F.array_sort(F.collect_list("edge")), " + ").alias("pattern"))
        return names.select("pattern", F.size("edges").cast("long").alias("size"), F.col("support").cast("long").alias("support"))
