"""Images of a dataset: single, full pyramid, and the adaptive tile index."""
