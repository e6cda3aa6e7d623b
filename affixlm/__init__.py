"""Affix segmentation of richly inflected languages on Spark."""
