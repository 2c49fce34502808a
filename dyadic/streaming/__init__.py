"""K-term synopses of streams and windowed node sums."""
