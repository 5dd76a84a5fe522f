"""Group communication as schedules of messages, and their cost."""
