"""Part of ruleloom; see README.md."""
