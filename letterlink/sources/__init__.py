"""Where texts come from, and how they become sentences and letters."""
