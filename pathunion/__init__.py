"""pathunion: unions of regular path queries evaluated with shared work on Spark."""
