"""Questions that stay open while copies go on, and windows over the stream of copies."""
