"""Part of the audience engine; see README.md."""
