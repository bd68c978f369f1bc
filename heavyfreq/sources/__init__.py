"""Readers and the streams and baskets that the methods run on."""
