"""Mining runs, their planning, measures and experiments."""
