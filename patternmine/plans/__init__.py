"""Screening plans: which sub-bodies are safe, which plans are legal, which are cheap."""
