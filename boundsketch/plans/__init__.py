"""Query rewriting and the sketch catalogue."""
