"""Clusters on streams: scoring, mini-batch updates, windows, joins and custom state."""
