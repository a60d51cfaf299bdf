"""The seven directed triangle classes."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Class ids and names.  Only the first id is certain; the order of 3 to 5 is a convention here.
CLASSES = (
    (1, "cycle"), (2, "transitive"), (3, "mutual_fed"), (4, "mutual_through"),
    (5, "mutual_shared_target"), (6, "two_mutual"), (7, "all_mutual"),
)
FORWARD, BACKWARD, MUTUAL = 1, 2, 3


def _out(side: Column, forward_is_out: bool) -> Column:
    """1 if a single side leaves the node in question, -1 if it enters, 0 if mutual."""
    leaves = FORWARD if forward_is_out else BACKWARD
    return F.when(side == MUTUAL, 0).when(side == leaves, 1).otherwise(-1)


def classify_triangle(ab: Column, ac: Column, bc: Column) -> Column:
    """Class id of a triangle a < b < c from its sides' labels: 1 lower to higher, 2 the reverse, 3 mutual.

    By the number of mutual sides, and by how the single sides leave the nodes: in a cycle
    every node has one out and one in; with one mutual side, its ends tell where both single sides point.
    """
    mutual = sum(((s == MUTUAL).cast("int") for s in (ab, ac, bc)), F.lit(0))
    at_a = _out(ab, True) + _out(ac, True)
    at_b = _out(ab, False) + _out(bc, True)
    at_c = _out(ac, False) + _out(bc, False)
    cycle = (at_a == 0) & (at_b == 0) & (at_c == 0)
    # the node that is not on the mutual side: both its sides are single
    third = F.when(ab == MUTUAL, at_c).when(ac == MUTUAL, at_b).otherwise(at_a)
    return (
        F.when(mutual == 3, 7)
        .when(mutual == 2, 6)
        .when((mutual == 1) & (third == 2), 3)
        .when((mutual == 1) & (third == -2), 5)
        .when(mutual == 1, 4)
        .when(cycle, 1)
        .otherwise(2)
    )


def class_name(class_id: Column) -> Column:
    return F.element_at(F.array(*[F.lit(n) for _, n in CLASSES]), class_id)
