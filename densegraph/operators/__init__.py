"""Preparation, discovery, hub reduction, block store, flow clustering and graph companions."""
