"""How gaps are handed to substreams."""
