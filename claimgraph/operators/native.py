"""The climbing passes in the JVM.

Spark's own compiler of generated code turns ``Climb.java`` and ``Wide.java`` into classes when a session first needs them;
Spark sends them to the executors like any jar, and column functions call them. A block that suits neither climbs in
``kernel``.
"""

from __future__ import annotations

import os
import tempfile
import zipfile

import numpy as np
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

from claimgraph.operators.kernel import Graph, lines

_CLASSES = {"claimgraph_climb": "Climb", "claimgraph_climb_wide": "Wide"}
#: Sources of a block that a long has bits for; values beyond which lists of edges (``wide``) take less time than tables.
_SOURCES, _NODES = 64, 64


def register(spark: SparkSession) -> None:
    for function, name in _CLASSES.items():
        if not any(f.name == function for f in spark.catalog.listFunctions(pattern=function)):
            _add(spark, function, name)


def _add(spark: SparkSession, function: str, name: str) -> None:
    jvm, jsession = spark._jvm, spark._jsparkSession
    with open(os.path.join(os.path.dirname(os.path.abspath(__file__)), f"{name}.java")) as f:
        source = f.read()
    compiler = jvm.org.codehaus.janino.SimpleCompiler()
    compiler.setParentClassLoader(jvm.java.lang.Thread.currentThread().getContextClassLoader())
    compiler.cook(source)
    path = os.path.join(tempfile.mkdtemp(prefix="claimgraph-"), f"claimgraph-{name.lower()}.jar")
    with zipfile.ZipFile(path, "w") as jar:
        for entry in compiler.getBytecodes().entrySet():
            jar.writestr(f"{entry.getKey().replace('.', '/')}.class", bytes(entry.getValue()))
    spark.sql(f"ADD JAR '{path}'")
    compiled = jsession.sharedState().jarClassLoader().loadClass(f"claimgraph.{name}").newInstance()
    jsession.udf().register(function, compiled, jvm.org.apache.spark.sql.types.DataType.fromDDL("array<double>"))


def climb(block: Column) -> Column:
    return F.call_function("claimgraph_climb", block)


def climb_wide(block: Column) -> Column:
    return F.call_function("claimgraph_climb_wide", block)


def small(nodes: int, sources: int) -> bool:
    return 0 < sources <= _SOURCES and 0 < nodes <= _NODES


def suits(g: Graph, objective: str = "db") -> bool:
    return objective == "db" and g.plain and len(g.counted) > 0 and small(len(g.attr), g.provided.shape[1])


def _bits(flags: np.ndarray) -> np.ndarray:
    packed = np.packbits(flags.astype(bool), axis=-1, bitorder="little")
    out = np.zeros((*packed.shape[:-1], 8), np.uint8)
    out[..., : packed.shape[-1]] = packed
    return out


def packed(g: Graph, inits: tuple[str, ...] = ("hungarian", "greedy"), orders: int = 3, cut: float = 0.9, most: int = 50, shuffles: int = 0, penalty: str = "relaxed", missing: str = "literal", phi_over: str = "key", fixed: bool = False, objective: str = "db", table: np.ndarray | None = None) -> bytes:
    """A block for ``climb``. ``table``: a clustering of which the objective with every single move is asked instead."""
    n, m = len(g.attr), g.provided.shape[1]
    ways = [] if table is not None else lines(g, inits, orders, cut, shuffles)
    head = [n, g.k, m, len(g.counted), penalty != "none", missing == "skip", phi_over == "key", fixed, most, len(ways), table is not None]
    ints = lambda *x: np.concatenate([np.asarray(y, np.int32).ravel() for y in x]).tobytes()
    fines = g.weights * (1 - g.p_violate) if penalty == "relaxed" else g.weights
    climbs = [np.unique(x, return_inverse=True)[1] for x in ([table] if table is not None else [])]
    for start, nodes in ways:
        climbs += [np.unique(start, return_inverse=True)[1], nodes]
    return b"".join([
        ints(head, g.attr, g.counted, [a in g.guarded for a in range(g.k)]), g.weights.astype(float).tobytes(), fines.astype(float).tobytes(),
        np.ascontiguousarray(g.sims, float).tobytes(), _bits(g.provided).tobytes(), _bits(g.support).tobytes(), ints(*climbs) if climbs else b"",
    ])
