"""Part of patternspark; see README.md."""
