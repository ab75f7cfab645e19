"""Part of rr; see README.md."""
