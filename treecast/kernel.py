"""One message at a time, in plain Python: what Spark runs over the rows of a message.

It is the mode in which the operators are the textbook ones, merge and scan included, and in which every piece of work
is counted and timed. Trees and matching are in `tree`, operators and their executor in `execution`."""

from __future__ import annotations

from treecast.execution import Meter, OperatorGraph, run_message
from treecast.tree import Tree, match, search

KernelPlan = OperatorGraph

__all__ = ["KernelPlan", "Meter", "OperatorGraph", "Tree", "match", "run_message", "search"]
