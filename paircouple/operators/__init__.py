"""Miners, pairs, contexts, objectives, training and measures."""
