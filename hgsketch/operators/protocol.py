"""The simultaneous protocol: each vertex sends one message made from its own hyperedges; a referee decodes them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.spec import Spec
from .cells import KEYS, sketch
from .local import LocalSketch


def messages(edges: DataFrame, spec: Spec) -> DataFrame:
    """vid, message: the cells of the vertex. Every player computes from its own hyperedges and the public seed."""
    cells = sketch(edges, spec)
    cell = F.struct(*[c for c in KEYS if c != "vid"], *spec.values)
    return cells.groupBy("vid").agg(F.sort_array(F.collect_list(cell)).alias("message"))


def referee(sent: DataFrame, vertices: DataFrame, spec: Spec, decoder):
    """Runs a decoder on messages only. decoder: LocalSketch to a result."""
    cells = sent.select("vid", F.explode("message").alias("m")).select("vid", "m.*").select(*KEYS, *spec.values)
    return decoder(LocalSketch.collect(cells, vertices, spec))


def simulate_protocol(edges: DataFrame, vertices: DataFrame, spec: Spec, decoder):
    return referee(messages(edges, spec), vertices, spec, decoder)
