"""Timelines, decoding, fitting, segmentation, clustering, baselines and measures."""
