"""Operators on pieces, tokens, losses and scores."""
