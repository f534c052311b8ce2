"""Relations, foreign keys and the graph they make."""

from __future__ import annotations

from dataclasses import dataclass, field


@dataclass(frozen=True)
class Relation:
    """A relation of the search: its key column, text columns and foreign-key columns (all keys become long)."""

    name: str
    key: str
    text: tuple[str, ...] = ()
    fks: tuple[str, ...] = ()


@dataclass(frozen=True)
class FkEdge:
    """One foreign key: ``child.child_col`` refers to ``parent``'s key. Identity is (child, child_col)."""

    parent: str
    child: str
    child_col: str


@dataclass(frozen=True)
class SchemaGraph:
    name: str
    relations: tuple[Relation, ...]
    edges: tuple[FkEdge, ...]
    _by_name: dict = field(default_factory=dict, compare=False, hash=False, repr=False)

    def __post_init__(self):
        self._by_name.update({r.name: r for r in self.relations})
        for e in self.edges:
            if e.parent not in self._by_name or e.child not in self._by_name:
                raise ValueError(f"edge {e} names an unknown relation")
            if e.child_col not in self._by_name[e.child].fks:
                raise ValueError(f"{e.child} has no foreign key column {e.child_col}")

    def relation(self, name: str) -> Relation:
        return self._by_name[name]

    def neighbours(self, name: str) -> list[tuple[FkEdge, str, bool]]:
        """(edge, other relation, is ``name`` the child) for every end of an edge at ``name``."""
        out = [(e, e.parent, True) for e in self.edges if e.child == name]
        return out + [(e, e.child, False) for e in self.edges if e.parent == name]

    def text_relations(self) -> list[str]:
        return [r.name for r in self.relations if r.text]


def commerce_graph(slim: bool = False) -> SchemaGraph:
    """Eight relations, eight edges, with a cycle; the slim variant has text on four relations only."""

    def text(name: str, *columns: str) -> tuple[str, ...]:
        return columns if not slim or name in ("nation", "customer", "supplier", "part") else ()

    relations = (
        Relation("region", "r_regionkey", text("region", "r_name")),
        Relation("nation", "n_nationkey", text("nation", "n_name"), ("n_regionkey",)),
        Relation("customer", "c_custkey", text("customer", "c_name", "c_mktsegment"), ("c_nationkey",)),
        Relation("supplier", "s_suppkey", text("supplier", "s_name"), ("s_nationkey",)),
        Relation("part", "p_partkey", text("part", "p_name", "p_brand", "p_type")),
        Relation("orders", "o_orderkey", text("orders", "o_orderpriority"), ("o_custkey",)),
        Relation("lineitem", "l_lineid", (), ("l_orderkey", "l_partkey", "l_suppkey")),
        Relation("events", "event_id", text("events", "event_type"), ("user_id",)),
    )
    edges = (
        FkEdge("region", "nation", "n_regionkey"),
        FkEdge("nation", "customer", "c_nationkey"),
        FkEdge("nation", "supplier", "s_nationkey"),
        FkEdge("customer", "orders", "o_custkey"),
        FkEdge("orders", "lineitem", "l_orderkey"),
        FkEdge("part", "lineitem", "l_partkey"),
        FkEdge("supplier", "lineitem", "l_suppkey"),
        FkEdge("customer", "events", "user_id"),
    )
    return SchemaGraph("commerce-slim" if slim else "commerce", relations, edges)


def document_graph() -> SchemaGraph:
    """Sources, documents, who wrote which, and links between documents over two parallel foreign keys."""
    relations = (
        Relation("source", "src_id", ("source",)),
        Relation("writes", "w_id", (), ("src_id", "doc_id")),
        Relation("documents", "doc_id", ("text",)),
        Relation("doclink", "link_id", (), ("prev_doc", "next_doc")),
    )
    edges = (
        FkEdge("source", "writes", "src_id"),
        FkEdge("documents", "writes", "doc_id"),
        FkEdge("documents", "doclink", "prev_doc"),
        FkEdge("documents", "doclink", "next_doc"),
    )
    return SchemaGraph("documents", relations, edges)


GRAPHS = {"commerce": lambda: commerce_graph(), "commerce-slim": lambda: commerce_graph(slim=True), "documents": document_graph}
