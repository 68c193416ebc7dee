"""The persistent topic and its paced streaming source."""
