"""Encoders, the projection head and its training, the n-gram language model and k-means."""
