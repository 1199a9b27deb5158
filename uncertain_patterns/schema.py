"""Fixed schemas, and the database type that all operators take."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame

GRAPHS = "graph_id bigint, n_vertices int, n_edges int, origin string"
VERTICES = "graph_id bigint, vid bigint, label string"
EDGES = "graph_id bigint, eid int, src bigint, dst bigint, label string, p double"
#: Decisions treat sums of doubles as equal within this.
TOLERANCE = 1e-9


@dataclass(frozen=True)
class GraphDB:
    """Uncertain graphs: a catalogue, labelled vertices, and edges with probabilities in (0, 1].

    ``directed``: edges run from ``src`` to ``dst`` and label triples keep that order.  ``labelled``: the edges with the
    labels ``lu`` and ``lv`` of their ends, where whoever made the database had them at hand.  ``rows``: the same written, a
    row (graph_id, edges) for each graph.
    """

    graphs: DataFrame
    vertices: DataFrame
    edges: DataFrame
    directed: bool = False
    labelled: DataFrame | None = None
    rows: DataFrame | None = None

    @property
    def spark(self):
        return self.edges.sparkSession

    def size(self) -> int:
        """Graphs of the catalogue, those without edges too."""
        return self.graphs.count()
