"""Operators over the fact table and its views: sizing, measures, chunks, storage, answers."""
