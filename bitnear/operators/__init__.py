"""Encoders, indexes, selects, joins, baselines and nearest neighbours."""
