"""Encodings to compare with: ternary rows, element-graph inlining, structure-mirroring tables."""
