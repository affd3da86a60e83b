"""The block kernel, its reference in 64-bit words, UTF-8, field building and SQL functions."""
