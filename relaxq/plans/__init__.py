"""Evaluation strategies: how a relaxation query becomes a DataFrame plan."""
