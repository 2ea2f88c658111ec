"""pathunion: functions."""
