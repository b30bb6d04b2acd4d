"""Hamming-range selects, joins and nearest neighbours over binary codes, as DataFrame plans."""
