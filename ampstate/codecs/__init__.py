"""Block codecs: 1-D arrays of doubles or floats to bytes, exactly or within an error bound."""

from ampstate.codecs.base import Bound, Codec, get, names

__all__ = ["Bound", "Codec", "get", "names"]
