"""Growth over streams of mentions: documents close at a watermark."""
