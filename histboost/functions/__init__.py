"""Histograms, interpolation, split scores, losses and ranking metrics."""
