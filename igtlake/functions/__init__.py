"""Part of igtlake."""
