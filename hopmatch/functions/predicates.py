"""Node conditions as Columns."""

from __future__ import annotations

from functools import reduce
from operator import and_, or_

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..model import Atom, Pattern, PatternNode


def atom_column(atom: Atom) -> Column:
    c, v = F.col(atom.attr), F.lit(atom.value)
    return {"=": c == v, "!=": c != v, "<": c < v, "<=": c <= v, ">": c > v, ">=": c >= v}[atom.op]


def node_column(node: PatternNode) -> Column:
    """The conjunction; null (some attribute undefined) counts as false, as ``filter`` and ``when`` take it."""
    return reduce(and_, map(atom_column, node.atoms), F.lit(True))


def any_node(pattern: Pattern) -> Column:
    """Whether some pattern node's condition holds: one filter that reaches the scan."""
    return reduce(or_, map(node_column, pattern.nodes))


def mask_column(pattern: Pattern) -> Column:
    """Bit k: the condition of the k-th pattern node holds."""
    bits = [F.when(node_column(n), F.lit(1 << k)).otherwise(F.lit(0)).cast("long") for k, n in enumerate(pattern.nodes)]
    return reduce(lambda a, b: a.bitwiseOR(b), bits)


def has_bit(mask: Column, k: int) -> Column:
    return mask.bitwiseAND(F.lit(1 << k).cast("long")) != 0
