"""pathunion: stats."""
