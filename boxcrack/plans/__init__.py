"""What a crack does: the side-code summary, the cascade that reads it, and tree maintenance."""
