"""Panels, windows, moments, graphs, solvers, scores and measures as DataFrame operators."""
