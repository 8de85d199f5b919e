"""Thresholds of learning, selection and upkeep. Values that no published figure fixes are marked as own choices."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class Config:
    min_freq: float = 0.0013  # share of the query frequency that a class must reach
    min_overlap: float = 0.0  # a set's overlap must exceed this to be kept
    min_support: float = 0.001  # own choice: share for a keyword set
    answer_limit: int = 100  # own choice: answers a source returns at most; below it a query is specific
    eps: float = 1e-6  # own choice: least spread, so that tightness stays finite
    window: int = 6000
    shift: int = 1000
    t_split: float = 1.5  # own choice
    t_merge: float = 2.0  # own choice
    t_min: float = 0.0013
    gamma: float = 0.9
    latency_unit_ms: float = 1000.0
    k: int = 2
    seed: int = 17
    radius: float = 0.1  # own choice
    group_above: int = 1000  # own choice: values of an attribute above which they are grouped before clustering
    most_values: int = 2300  # values of an attribute that one clustering task takes
    prune_access: bool = True  # drop frequent classes that too few queries map to
    prune_in_task: int = 200_000  # own choice: signatures of queries up to which one task prunes exactly
    class_rows: int = 100_000  # own choice: sides of classes (and their sets) up to this many rows are sent to all
    broadcast_rows: int = 1_000_000  # sides above this many rows are shuffled, not sent to all


DEFAULT = Config()
#: The four classificatory attributes, in the order of class keys.
ATTRIBUTES = ("title", "author", "venue", "year")
SHORT = {"title": "t", "author": "a", "venue": "v", "year": "y"}
