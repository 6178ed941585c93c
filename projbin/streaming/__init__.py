"""Histograms and labels of streams."""
