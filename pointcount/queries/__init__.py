"""Registered queries with their SQL twins, by topic."""

from . import algebra, live, measures, relational, sketches, sqlsurface, streams, tasks


def catalog() -> dict:
    """name -> (query(spark, sf_dir), SQL text or None)."""
    out = {}
    for part in (streams, sketches, measures, algebra, tasks, relational, live, sqlsurface):
        clash = out.keys() & part.CATALOG.keys()
        if clash:
            raise ValueError(f"names used twice: {clash}")
        out |= part.CATALOG
    return out
