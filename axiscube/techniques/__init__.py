"""One-dimensional encodings."""

from .core import (  # noqa: F401
    Anchored,
    AxisEncoding,
    Coeff,
    Local,
    LowerBound,
    Nested,
    Prefix,
    Raw,
    averaging,
    bit_tree,
    check_complete,
    encoding_from_hierarchy,
    make,
    register_encoding,
)
