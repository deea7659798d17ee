"""Plan-time objects: patterns, their symmetries, matching orders."""
