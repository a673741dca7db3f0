"""Streams of samples: windows that delineate, and densities that add up."""

from .samples import kde_state, region_stream, sample_stream, windowed_counts

__all__ = ["kde_state", "region_stream", "sample_stream", "windowed_counts"]
