"""Aggregates over duplicate groups, as column expressions that combine before they move."""

from __future__ import annotations

from pyspark.sql import Column, functions as F

from .text import _c


def group_representative(page: Column | str, key: Column | str) -> Column:
    """The page of a group that represents it: the one with the least key. In SQL: ``min_by(page, key)``."""
    return F.min_by(_c(page), _c(key))


def representative_signature(page: Column | str, key: Column | str, shingles: Column | str) -> Column:
    """Struct (page_id, shingles) of the representative, in the same pass over the group."""
    return F.min_by(F.struct(_c(page).alias("page_id"), _c(shingles).alias("shingles")), _c(key))
