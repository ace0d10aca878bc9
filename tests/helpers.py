"""What several test modules need."""


def same(a, b) -> bool:
    """Equal multisets of rows."""
    return a.exceptAll(b.select(*a.columns)).isEmpty() and b.select(*a.columns).exceptAll(a).isEmpty()
