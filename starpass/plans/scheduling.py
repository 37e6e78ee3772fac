"""Executors and tasks laid out so that a node holds each table once."""

from __future__ import annotations

from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.resource import ExecutorResourceRequests, ResourceProfile, ResourceProfileBuilder, TaskResourceRequests
from pyspark.sql import SparkSession


def executor_layout(nodes: int, cores: int, memory_mb: int, reserve: float = 0.1) -> dict[str, int]:
    """One executor for each node with all its cores: tables are shared by its threads, tasks find them where they are."""
    heap = int(memory_mb * (1 - reserve) * 0.75)
    return {"instances": nodes, "cores": cores, "memory_mb": heap, "overhead_mb": int(memory_mb * (1 - reserve)) - heap, "slots": nodes * cores}


def star_resource_profile(cores: int, memory_mb: int, whole_node: bool = False) -> ResourceProfile:
    """Fat executors; with whole_node a task asks for all cores, so that a node never runs two (the memory-hungry task)."""
    executor = ExecutorResourceRequests().cores(cores).memory(f"{memory_mb}m")
    task = TaskResourceRequests().cpus(cores if whole_node else 1)
    return ResourceProfileBuilder().require(executor).require(task).build


@contextmanager
def with_pool(spark: SparkSession, name: str) -> Iterator[None]:
    """Jobs of this thread go to a fair-scheduler pool."""
    sc = spark.sparkContext
    before = sc.getLocalProperty("spark.scheduler.pool")
    sc.setLocalProperty("spark.scheduler.pool", name)
    try:
        yield
    finally:
        sc.setLocalProperty("spark.scheduler.pool", before)
