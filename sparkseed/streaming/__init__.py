"""Query streams against a static index, windows and keyed state."""
