"""Choice of strategy and plan inspection."""
