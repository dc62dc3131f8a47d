"""The thirteen relations of two half-open intervals, as boolean columns."""

from __future__ import annotations

from pyspark.sql import Column


def relations(s1: Column, e1: Column, s2: Column, e2: Column) -> dict[str, Column]:
    return {
        "before": e1 < s2,
        "meets": e1 == s2,
        "overlaps": (s1 < s2) & (s2 < e1) & (e1 < e2),
        "starts": (s1 == s2) & (e1 < e2),
        "during": (s1 > s2) & (e1 < e2),
        "finishes": (s1 > s2) & (e1 == e2),
        "equals": (s1 == s2) & (e1 == e2),
        "after": s1 > e2,
        "met_by": s1 == e2,
        "overlapped_by": (s2 < s1) & (s1 < e2) & (e2 < e1),
        "started_by": (s1 == s2) & (e1 > e2),
        "contains": (s1 < s2) & (e1 > e2),
        "finished_by": (s1 < s2) & (e1 == e2),
    }


def intersects(s1: Column, e1: Column, s2: Column, e2: Column) -> Column:
    return (s1 < e2) & (s2 < e1)
