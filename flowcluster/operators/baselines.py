"""Simpler ways to choose a vertex's module, and connected components."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.state import save
from .graph import FlowGraph


def _top(g: FlowGraph, assign: DataFrame, weight) -> DataFrame:
    near = g.arcs.join(assign.select(F.col("v").alias("dst"), "module"), "dst").groupBy("src", "module").agg(weight.alias("k"))
    top = near.groupBy("src").agg(F.min(F.struct((-F.col("k")).alias("k"), "module")).alias("x"))
    chosen = top.select(F.col("src").alias("v"), F.col("x.module").alias("to"))
    return assign.join(chosen, "v", "left").select("v", F.coalesce("to", "module").alias("module"))


def majority_vote(g: FlowGraph, assign: DataFrame) -> DataFrame:
    """(v, module): each vertex takes the module that most of its neighbours have, ties to the smaller."""
    return _top(g, assign, F.count("*"))


def max_flow(g: FlowGraph, assign: DataFrame) -> DataFrame:
    """(v, module): each vertex takes the module that it shares most arc weight with, ties to the smaller."""
    return _top(g, assign, F.sum("w"))


def components(links: DataFrame) -> DataFrame:
    """(v, component): the least vertex reachable; labels are passed on and shortened until none changes."""
    both = F.explode(F.array(F.struct(F.col("src").alias("v"), F.col("dst").alias("u")), F.struct(F.col("dst").alias("v"), F.col("src").alias("u"))))
    near = save(links.select(both.alias("x")).select("x.v", "x.u").distinct(), "near")
    labels = save(near.groupBy("v").agg(F.min("u").alias("u")).select("v", F.least("v", "u").alias("component")), "labels")
    while True:
        told = near.join(labels.select(F.col("v").alias("u"), "component"), "u").groupBy("v").agg(F.min("component").alias("told"))
        step = labels.join(told, "v").select("v", F.col("component").alias("before"), F.least("component", "told").alias("next"))
        ahead = labels.select(F.col("v").alias("next"), F.col("component").alias("ahead"))
        step = save(step.join(ahead, "next").select("v", "before", F.least("next", "ahead").alias("component")), "labels")
        labels = step.select("v", "component")
        if step.where("before <> component").isEmpty():
            return labels
