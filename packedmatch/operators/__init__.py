"""Codes, anchors and searches: kernels and their DataFrame forms."""
