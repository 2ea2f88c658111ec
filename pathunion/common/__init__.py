"""pathunion: common."""
