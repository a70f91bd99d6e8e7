"""Similarity joins over collections of rooted, ordered, labelled trees, as DataFrame plans."""
