"""Vertex-centric graph analytics in synchronous rounds, as DataFrame plans."""
