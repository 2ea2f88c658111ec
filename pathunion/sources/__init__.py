"""pathunion: sources."""
