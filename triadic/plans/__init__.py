"""Planning from degree statistics, and plan inspection."""
