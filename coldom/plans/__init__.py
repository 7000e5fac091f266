"""Physical-plan helpers."""
