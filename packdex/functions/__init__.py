"""Column functions: integer codes, code vectors, selector codes and byte payloads."""
