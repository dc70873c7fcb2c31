"""What SQL text can use: views of a graph and registered functions."""

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from gridbfs.operators.codec import _unpack
from gridbfs.operators.construct import GraphHandle


def register_functions(spark: SparkSession) -> None:
    """owner_of(v, p), local_of(v, p), vlq_len(x) as inlined SQL expressions; explode_packet(payload) as a table function."""
    spark.sql("create or replace temporary function owner_of(v bigint, p int) returns int return cast(pmod(v, p) as int)")
    spark.sql("create or replace temporary function local_of(v bigint, p int) returns bigint return v div p")
    cases = " ".join(f"when x < {1 << 7 * k} then {k}" for k in range(1, 9))
    spark.sql(f"create or replace temporary function vlq_len(x bigint) returns int return case {cases} else 9 end")

    @F.udtf(returnType="u bigint, local bigint")
    class ExplodePacket:
        def eval(self, payload: bytes):
            u, local = _unpack(bytes(payload), "vlq")
            yield from zip(u.tolist(), local.tolist(), strict=True)

    spark.udtf.register("explode_packet", ExplodePacket)


def register_graph(graph: GraphHandle, state=None, prefix: str = "") -> None:
    """Views edges, adjacency, degrees and bfs_state for SQL text."""
    graph.edges.createOrReplaceTempView(f"{prefix}edges")
    graph.adj.createOrReplaceTempView(f"{prefix}adjacency")
    graph.degrees.createOrReplaceTempView(f"{prefix}vertices")
    if state is not None:
        state.createOrReplaceTempView(f"{prefix}bfs_state")
