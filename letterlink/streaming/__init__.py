"""Training and scoring on streams."""
