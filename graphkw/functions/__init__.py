"""Column functions: text, scores, and what SQL users can call."""
